"""Chunks: maximal stretches of one value in consecutive rows of a sorted table.

The sort is by range partitions.  Each partition is read once in order and reduced to one small
row: how many times each column changes, how many rows start a new k-tuple, its first and last rows.  The
driver stitches those rows (one per partition), so no window ever spans the table.

``virtual`` counts work on the distinct tuples instead of the rows: adjacent equal rows cannot
start a chunk, so a sort of the distinct tuples has exactly the chunks of the sort of all rows.  Where
few tuples are distinct, nothing of the table's size is shuffled.
"""
from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.operators.rows import lexicographic
from runwise.session import materialize, ship_code


def _hashed(df: DataFrame, cols: list[str]) -> list[Column]:
    """Equality of values as equality of 64-bit numbers; null, NaN and -0.0 as in grouping."""
    out = []
    kinds = dict(df.dtypes)
    for c in cols:
        v = F.col(c)
        if kinds[c] in ("double", "float"):
            v = F.when(v == 0, F.lit(0.0)).when(F.isnan(v), F.lit(float("nan"))).otherwise(v)
        out.append(F.when(v.isNull(), F.lit(-1)).otherwise(F.xxhash64(v)).alias(f"h_{len(out)}"))
    return out


def _matrix(batch: pa.RecordBatch, m: int) -> np.ndarray:
    return np.stack([np.asarray(batch.column(i)) for i in range(m)], axis=1)


def _summaries(hashed: DataFrame, m: int) -> list[dict]:
    """Partition summaries of sorted rows, in partition order: n, first, last, changes and new tuples by column."""

    def run(batches: Iterator[pa.RecordBatch]):
        first = last = None
        n, changes, fresh = 0, np.zeros(m, np.int64), np.zeros(m, np.int64)
        for b in batches:
            if not b.num_rows:
                continue
            x = _matrix(b, m)
            if first is None:
                first = x[0]
            y = x if last is None else np.vstack([last, x])
            diff = y[1:] != y[:-1]
            changes += diff.sum(0)
            fresh += np.logical_or.accumulate(diff, axis=1).sum(0)
            n += len(x)
            last = x[-1]
        if n:
            yield pa.RecordBatch.from_pydict({
                "pid": pa.array([TaskContext.get().partitionId()], pa.int32()), "n": [n], "first": [first.tolist()], "last": [last.tolist()], "changes": [changes.tolist()], "fresh": [fresh.tolist()]})

    ship_code(hashed.sparkSession)
    rows = hashed.mapInArrow(run, "pid int, n long, first array<long>, last array<long>, changes array<long>, fresh array<long>").collect()
    return [r.asDict() for r in sorted(rows, key=lambda r: r.pid)]


def _stitch(parts: list[dict], m: int) -> tuple[int, np.ndarray, np.ndarray]:
    """(rows, chunks, tuples) by column."""
    if not parts:
        return 0, np.zeros(m, np.int64), np.zeros(m, np.int64)
    chunks, tuples = np.ones(m, np.int64), np.ones(m, np.int64)
    for i, p in enumerate(parts):
        chunks += p["changes"]
        tuples += p["fresh"]
        if i:
            diff = np.array(parts[i - 1]["last"]) != np.array(p["first"])
            chunks += diff
            tuples += np.logical_or.accumulate(diff)
    return sum(p["n"] for p in parts), chunks, tuples


def first_diff(df: DataFrame, order: list[str], partitions: int | None = None, presorted: list[str | Column] | None = None) -> dict:
    """All chunk counts and all T_k of an order in one sort and one pass: {n, chunks, tuples}."""
    keys = presorted or list(order)
    srt = lexicographic(df, keys, partitions).select(*_hashed(df, order))
    n, chunks, tuples = _stitch(_summaries(srt, len(order)), len(order))
    return {"n": n, "chunks": chunks.tolist(), "tuples": tuples.tolist()}


def virtual(df: DataFrame, order: list[str], partitions: int | None = None) -> dict:
    """The same numbers from the distinct tuples (n is then the number of those)."""
    return first_diff(df.groupBy(*order).agg(F.lit(1).alias("one")).select(*order), order, partitions)


def distinct_tuples(df: DataFrame, order: list[str]) -> DataFrame:
    """Distinct full tuples with their numbers of rows, kept for reuse by several orders of the same columns."""
    return materialize(df.groupBy(*order).agg(F.count(F.lit(1)).alias("cnt")), "tuples")


def count_frame(df: DataFrame, order: list[str], how: str = "virtual", partitions: int | None = None) -> DataFrame:
    """(k, column, t_k, chunks, merges): measured prefixes and chunks; merges = t_k - chunks are accidental."""
    got = virtual(df, order, partitions) if how == "virtual" else first_diff(df, order, partitions)
    rows = [(k + 1, c, got["tuples"][k], got["chunks"][k], got["tuples"][k] - got["chunks"][k]) for k, c in enumerate(order)]
    return df.sparkSession.createDataFrame(rows, "k int, column string, t_k long, chunks long, merges long")


def tuple_counts(df: DataFrame, order: list[str]) -> DataFrame:
    """(k, t_k) by a cascade: the distinct k-prefixes are those of the distinct (k+1)-prefixes."""
    cur, parts = distinct_tuples(df, order), []
    for k in range(len(order), 0, -1):
        cur = cur.groupBy(*order[:k]).agg(F.lit(1).alias("cnt"))
        parts.append(cur.agg(F.lit(k).alias("k"), F.count(F.lit(1)).alias("t_k")))
    out = parts[-1]
    for p in parts[-2::-1]:
        out = out.unionByName(p)
    return out


_PIECE = "pid int, col int, value string, start long, len long, spanned long, is_first boolean, is_last boolean, first_prefix long, last_prefix long, h long"


def _pieces(srt: DataFrame, m: int) -> DataFrame:
    """Chunks within each partition of a sorted frame (hashes, then values as text), start counted in the partition."""

    def run(batches: Iterator[pa.RecordBatch]):
        hs, vs = [], []
        for b in batches:
            if b.num_rows:
                hs.append(_matrix(b, m))
                vs.append([b.column(m + i) for i in range(m)])
        if not hs:
            return
        x = np.vstack(hs)
        n, pid = len(x), TaskContext.get().partitionId()
        prefix = np.zeros(n, np.int64)
        with np.errstate(over="ignore"):
            for i in range(m):
                change = np.concatenate([[True], x[1:, i] != x[:-1, i]])
                start = np.flatnonzero(change)
                end = np.append(start[1:], n)
                moved = np.concatenate([[0], np.cumsum(prefix[1:] != prefix[:-1])])
                value = pa.chunked_array([v[i] for v in vs]).take(pa.array(start)).combine_chunks()
                k = len(start)
                edge = np.zeros(k, bool)
                first, last = edge.copy(), edge.copy()
                first[0], last[-1] = True, True
                yield pa.RecordBatch.from_arrays([
                    pa.array(np.full(k, pid, np.int32)), pa.array(np.full(k, i, np.int32)), value, pa.array(start), pa.array(end - start), pa.array(moved[end - 1] - moved[start] + 1),
                    pa.array(first), pa.array(last), pa.array(prefix[start]), pa.array(prefix[end - 1]), pa.array(x[start, i])],
                    ["pid", "col", "value", "start", "len", "spanned", "is_first", "is_last", "first_prefix", "last_prefix", "h"])
                prefix = prefix * np.int64(0x5851F42D4C957F2D) + x[:, i] + np.int64(1)

    ship_code(srt.sparkSession)
    return srt.mapInArrow(run, _PIECE)


def list_chunks(df: DataFrame, order: list[str], keys: list[str | Column] | None = None, partitions: int | None = None) -> DataFrame:
    """(column, value, start, len, spanned): every chunk of every column of the sorted table.

    ``keys`` sort the rows if that is not ``order`` itself.  ``spanned`` counts the distinct prefixes (values of the columns
    before) among a chunk's rows; more than one makes it an accidental chunk.  Chunks that cross
    partitions are joined on the driver, from two rows per partition and column.  A task holds one
    partition's order columns.
    """
    spark, m = df.sparkSession, len(order)
    srt = lexicographic(df, keys or list(order), partitions)
    srt = srt.select(*_hashed(df, order), *[F.col(c).cast("string").alias(f"v_{i}") for i, c in enumerate(order)])
    pieces = materialize(_pieces(srt, m), "pieces")
    sizes = sorted((r.pid, r.n) for r in pieces.where("col = 0").groupBy("pid").agg(F.sum("len").alias("n")).collect())
    offset, at = {}, 0
    for pid, n in sizes:
        offset[pid] = at
        at += n
    ends = pieces.where("is_first or is_last").orderBy("col", "pid", "start").collect()
    joined, cur = [], None
    for r in ends:
        start = offset[r.pid] + r.start
        if cur and cur["col"] == r["col"] and cur["end"] == start and cur["h"] == r.h and r.is_first:
            cur["end"] = start + r.len
            cur["spanned"] += r.spanned - (cur["last_prefix"] == r.first_prefix)
            cur["last_prefix"] = r.last_prefix
            continue
        if cur:
            joined.append(cur)
        cur = {"col": r["col"], "value": r.value, "start": start, "end": start + r.len, "spanned": r.spanned, "last_prefix": r.last_prefix, "h": r.h}
    if cur:
        joined.append(cur)
    names = F.lit(list(order))
    edge = spark.createDataFrame([(order[c["col"]], c["value"], c["start"], c["end"] - c["start"], c["spanned"]) for c in joined], "column string, value string, start long, len long, spanned long")
    if not offset:
        return edge
    off = F.broadcast(spark.createDataFrame(sorted(offset.items()), "pid int, off long"))
    inner = pieces.where("not is_first and not is_last").join(off, "pid")
    inner = inner.select(F.element_at(names, F.col("col") + 1).alias("column"), "value", (F.col("start") + F.col("off")).alias("start"), "len", "spanned")
    return inner.unionByName(edge)


def accidental(chunks: DataFrame) -> DataFrame:
    """(column, chunks, accidental, merges): chunks over several prefixes, and the boundaries they swallow."""
    return chunks.groupBy("column").agg(
        F.count(F.lit(1)).alias("chunks"), F.sum((F.col("spanned") > 1).cast("long")).alias("accidental"), F.sum(F.col("spanned") - 1).alias("merges"))


def length_histogram(chunks: DataFrame) -> DataFrame:
    """(column, len, chunks): how many chunks have which length."""
    return chunks.groupBy("column", "len").agg(F.count(F.lit(1)).alias("chunks"))


def boundary_merges(df: DataFrame, order: list[str]) -> DataFrame:
    """(column, t_k, merges) of the last column by the identity chunks = T_k - merges, in joins and windows only.

    For neighbouring prefix groups the last value of one is compared with the first of the next.
    Windows run inside a (k-2)-prefix; between (k-2)-prefixes first and last values move up level by
    level, so only the values of the first column ever meet in one window.
    """
    from pyspark.sql.window import Window

    c = order[-1]
    cur = df.groupBy(*order).agg(F.lit(1).alias("one"))
    t = cur.agg(F.count(F.lit(1)).alias("t_k"))
    cur = cur.groupBy(*order[:-1]).agg(F.min(c).alias("lo"), F.max(c).alias("hi"), F.lit(0).cast("long").alias("merges"))
    for j in range(len(order) - 2, -1, -1):
        w = (Window.partitionBy(*order[:j]) if j else Window.partitionBy(F.lit(0))).orderBy(F.col(order[j]).asc_nulls_first())
        cur = cur.withColumn("hit", F.when(F.row_number().over(w) > 1, F.lag("hi").over(w).eqNullSafe(F.col("lo")).cast("long")).otherwise(0))
        firsts = F.min(F.struct(F.col(order[j]).alias("k"), F.col("lo").alias("x")))["x"]
        lasts = F.max(F.struct(F.col(order[j]).alias("k"), F.col("hi").alias("x")))["x"]
        cur = cur.groupBy(*order[:j]).agg(firsts.alias("lo"), lasts.alias("hi"), F.sum(F.col("merges") + F.col("hit")).alias("merges"))
    return cur.select("merges").crossJoin(t).select(F.lit(c).alias("column"), "t_k", "merges")
