"""Line deduplication over levelled sorted runs of line hashes.

State is two levelled sets of *runs*: tables of (line hash, documents holding it, last_doc), bucketed and sorted by
hash, so that runs meet by merge joins without being shuffled again.  Batches come in falling ranges of doc_id.  A batch is reduced to
one row per distinct line and merge-joined against the runs.  What the anti join leaves are lines never seen: they are
written as a run, with the batch's largest doc_id as the one that keeps the line.  Lines that some run holds
only add to a count, in runs of their own.  When a level holds ``fanout`` runs they are merged into one run of the next
level, so a batch meets O(fanout * log(batches)) runs and every row is rewritten O(log(batches)) times.

Lines go back to their documents by a shuffled join; the HOT most frequent ones, a list of fixed size, by a broadcast, so no
key of the shuffle holds more than 1 / HOT of all lines.

Cases: null or empty text is one empty line; a line without visible characters has an empty key;
rows that repeat a doc_id are one document: a line counts once for it, and each row loses its own lines;
empty tables give empty results; any further column of the input is ignored, whatever its name; all null
doc_ids are one document, smaller than any other.
"""
from __future__ import annotations

import functools
import uuid

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.llm.common import WS_CHARS, delete_path, discard, materialize, scratch_root

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_HASH = ["h1", "h2"]
#: Lines that are broadcast to the documents; all others are shuffled.
HOT = 4096


def line_key(line: Column) -> Column:
    """The line without white space at its ends, A-Z in lower case."""
    return F.translate(F.btrim(line, F.lit(WS_CHARS)), _UPPER, _LOWER)


def lines_of(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def keyed_lines(docs: DataFrame, min_chars: int = 20) -> DataFrame:
    """(doc_id, print, pos, h1, h2) of every line whose key has at least ``min_chars`` code points; print is the text's hash."""
    at = docs.select("doc_id", F.xxhash64("text").alias("print"), F.posexplode(lines_of(F.col("text"))).alias("pos", "line"))
    at = at.select("doc_id", "print", "pos", line_key(F.col("line")).alias("key")).where(F.length("key") >= min_chars)
    return at.select("doc_id", "print", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit("second"), F.col("key")).alias("h2"))


class Levels:
    """Runs of (h1, h2, n_docs, last_doc), no key twice in a run; a full level is merged into one run of the next."""

    def __init__(self, spark, fanout: int = 2):
        self.spark, self.fanout = spark, fanout
        self.buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.levels: list[list[str]] = []

    def write(self, df: DataFrame) -> str:
        """Name of a new table, bucketed and sorted by hash, in the scratch folder."""
        name = f"rw_run_{uuid.uuid4().hex}"
        to = df.select("h1", "h2", "n_docs", "last_doc").write.format("parquet").option("path", f"{scratch_root(self.spark)}/{name}")
        to.bucketBy(self.buckets, *_HASH).sortBy(*_HASH).saveAsTable(name)
        return name

    def drop(self, name: str) -> None:
        self.spark.sql(f"DROP TABLE IF EXISTS {name}")
        delete_path(self.spark, f"{scratch_root(self.spark)}/{name}")

    def add(self, name: str) -> None:
        """Take a table that ``write`` made as a run of level 0."""
        level = 0
        while True:
            if len(self.levels) <= level:
                self.levels.append([])
            self.levels[level].append(name)
            if len(self.levels[level]) < self.fanout:
                return
            runs, self.levels[level] = self.levels[level], []
            name = self.write(merged([self.spark.table(r) for r in runs]))
            for r in runs:
                self.drop(r)
            level += 1

    def runs(self) -> list[DataFrame]:
        return [self.spark.table(r) for level in self.levels for r in level]

    def clear(self) -> None:
        for level in self.levels:
            for name in level:
                self.drop(name)
        self.levels = []


def merged(runs: list[DataFrame]) -> DataFrame:
    """One run of several: a merge of sorted tables; counts add up, and the run that names a last_doc says it."""

    def two(a: DataFrame, b: DataFrame) -> DataFrame:
        j = a.alias("a").join(b.alias("b").hint("merge"), _HASH, "full_outer")
        n = F.coalesce("a.n_docs", F.lit(0)) + F.coalesce("b.n_docs", F.lit(0))
        return j.select(*_HASH, n.alias("n_docs"), F.coalesce("a.last_doc", "b.last_doc").alias("last_doc"))

    return functools.reduce(two, runs)


class LineRuns:
    """Which lines were seen, where last, and in how many documents; ``add`` batches in falling ranges of doc_id."""

    def __init__(self, spark, fanout: int = 2):
        self.spark, self.seen, self.counts = spark, Levels(spark, fanout), Levels(spark, fanout)

    def split(self, batch: DataFrame) -> tuple[DataFrame, DataFrame]:
        """The batch's lines that no run holds, and the others: merge anti joins, run by run."""
        fresh, known = batch, []
        for run in self.seen.runs():
            run = run.select(*_HASH).hint("merge")
            known.append(batch.join(run, _HASH, "left_semi"))  # runs share no line, so neither do these
            fresh = fresh.join(run, _HASH, "left_anti")
        return fresh, functools.reduce(DataFrame.unionByName, known) if known else batch.where(F.lit(False))

    def add(self, lines: DataFrame) -> None:
        """Add the lines (h1, h2, doc_id) of documents whose ids are smaller than all before."""
        batch = lines.select(*_HASH, "doc_id").distinct().groupBy(*_HASH).agg(F.count(F.lit(1)).alias("n_docs"), F.max("doc_id").alias("last_doc"))
        name = self.seen.write(batch)
        if self.seen.runs():
            fresh, known = self.split(self.spark.table(name))
            new, more = self.seen.write(fresh), self.counts.write(known.select(*_HASH, "n_docs", F.lit(None).cast("long").alias("last_doc")))
            self.seen.drop(name)
            self.counts.add(more)
            name = new
        self.seen.add(name)

    def state(self) -> DataFrame:
        """(h1, h2, n_docs, last_doc) of every line added."""
        return merged(self.seen.runs() + self.counts.runs())

    def clear(self) -> None:
        self.seen.clear()
        self.counts.clear()


def _falling_ranges(docs: DataFrame, batches: int) -> list[Column]:
    """Conditions on doc_id that part the documents into about equal batches, largest ids first, nulls last."""
    at = docs.agg(F.percentile_approx("doc_id", F.array(*[F.lit(k / batches) for k in range(1, batches)]), 10_000).alias("q")).first().q if batches > 1 else None
    cuts = sorted(set(at or []), reverse=True)
    out, above = [], None
    for c in [*cuts, None]:
        low = F.lit(True) if c is None else F.coalesce(F.col("doc_id") >= c, F.lit(False))
        out.append(low if above is None else low & F.coalesce(F.col("doc_id") < above, F.lit(c is None)))
        above = c
    return out


def dedup_lines(docs: DataFrame, min_chars: int = 20, min_docs: int = 3, batches: int = 4, fanout: int = 2,
                carry: list[str] | None = None) -> DataFrame:
    """Drop each line with a long enough key that ``min_docs`` documents hold, but in the largest doc_id.

    Returns (doc_id, text, kept_text, n_lines, n_dropped) and the columns of ``carry`` for each input row.
    """
    spark = docs.sparkSession
    extra = [f"carry_{i}" for i in range(len(carry or []))]
    docs = docs.select("doc_id", "text", *[F.col(c).alias(x) for c, x in zip(carry or [], extra, strict=True)])
    lines = materialize(keyed_lines(docs, min_chars), "lines")
    runs = LineRuns(spark, fanout=fanout)
    for part in _falling_ranges(docs, batches):
        runs.add(lines.where(part))
    common = materialize(runs.state().where(F.col("n_docs") >= min_docs), "common")
    runs.clear()
    hot = materialize(common.orderBy(F.desc("n_docs"), *_HASH).limit(HOT), "hot-lines")
    often = lines.join(F.broadcast(hot), _HASH)
    rest = lines.join(F.broadcast(hot.select(*_HASH)), _HASH, "left_anti").join(common.join(F.broadcast(hot.select(*_HASH)), _HASH, "left_anti"), _HASH)
    gone = often.unionByName(rest).where(~F.col("doc_id").eqNullSafe(F.col("last_doc")))
    # rows of one id and text lose the same lines
    gone = gone.groupBy("doc_id", "print").agg(F.sort_array(F.collect_set("pos")).alias("gone_at")).select(F.col("doc_id").alias("gone_id"), F.col("print").alias("gone_print"), "gone_at")
    gone = materialize(gone, "gone")
    discard(lines, common, hot)
    # always by shuffle, without sorting texts: what is gone grows with the corpus, so it is never broadcast
    joined = docs.join(gone.hint("shuffle_hash"), F.col("doc_id").eqNullSafe(F.col("gone_id")) & (F.xxhash64("text") == F.col("gone_print")), "left")
    all_lines = lines_of(F.col("text"))
    # a flag a line, from the gaps between dropped ones: linear in the lines
    before = F.concat(F.array(F.lit(-1)), F.slice("gone_at", 1, F.greatest(F.size("gone_at") - 1, F.lit(0))))
    upto = F.flatten(F.zip_with("gone_at", before, lambda g, p: F.concat(F.array_repeat(F.lit(False), g - p - 1), F.array(F.lit(True)))))
    flags = F.concat(upto, F.array_repeat(F.lit(False), F.size(all_lines) - 1 - F.element_at("gone_at", -1)))
    kept = F.when(F.col("gone_at").isNull(), F.coalesce("text", F.lit(""))).otherwise(
        F.array_join(F.zip_with(all_lines, flags, lambda line, out: F.when(~out, line)), "\n"))
    return joined.select(
        "doc_id", "text", *[F.col(x).alias(c) for c, x in zip(carry or [], extra, strict=True)], kept.alias("kept_text"), F.size(all_lines).cast("long").alias("n_lines"),
        F.coalesce(F.size("gone_at"), F.lit(0)).cast("long").alias("n_dropped"))


def query(docs: DataFrame) -> DataFrame:
    out = dedup_lines(docs)
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2(F.col("kept_text"), 256).alias("kept_sha256"))


ORACLE = """
WITH l AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line,
         generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) AS pos
  FROM documents
), k AS (
  SELECT doc_id, pos, line,
         translate(trim(line, chr(32) || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                   'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key
  FROM l
), c AS (
  SELECT key, max(doc_id) AS last_doc FROM k WHERE length(key) >= 20
  GROUP BY key HAVING count(DISTINCT doc_id) >= 3
), m AS (
  SELECT k.doc_id, k.pos, k.line, (c.key IS NOT NULL AND k.doc_id <> c.last_doc) AS gone
  FROM k LEFT JOIN c ON k.key = c.key
)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (gone))::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""
