"""Mixing sources to target weights by entropy balancing.

Each document i of source s, of u_i = size_i / mean size of s, gets a rate
``cap / (1 + (cap - 1) * exp(-lambda_s * u_i))``: the exponential tilt of the base rate 1 under the
entropy of rates bounded by ``cap``, as no document may be taken more often (without the bound it is exp(lambda_s * u_i)).
lambda_s solves the convex dual of the constraint sum_i rate_i * size_i = target_s.  The dual needs only how many documents have which size, so one
aggregation of the corpus gives a (source, size) histogram and every Newton iteration is one
distributed aggregation of that histogram; the driver holds one number per source.  Rates become
copies by systematic rounding in small hash buckets ordered by size, and what remains of each
source's constraint is spread over a few documents of falling size.

Everything is made of DataFrame functions.  Sums of doubles may differ in the last bits between
runs, so lambdas are solved far below the precision to which they are then rounded; reruns agree.

Cases: null text has size 0; a null source is a source of its own and comes last; empty and
zero-sized tables have targets 0 and nothing taken; rows that repeat a doc_id are rated by their own sizes and
rounded one by one; a null doc_id is an id like another; extra columns are ignored.
"""
from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from runwise.llm.common import discard, materialize, word_count

#: Tables of at most so many counted, short rows are broadcast; larger ones are shuffled.
BROADCAST_ROWS = 100_000


def water_fill(sizes: list[float], weights: list[float], cap: float) -> list[float]:
    """Shares of sum(sizes) by weight, none above cap * size; the excess is reshared by weight."""
    total = float(sum(sizes))
    out, free = [0.0] * len(sizes), set(range(len(sizes)))
    left = total
    while free:
        level = left / sum(weights[i] for i in sorted(free))
        over = [i for i in sorted(free) if weights[i] * level > cap * sizes[i]]
        if not over:
            for i in free:
                out[i] = weights[i] * level
            break
        for i in over:
            out[i] = cap * sizes[i]
            free.discard(i)
        left = total - sum(out[i] for i in range(len(sizes)) if i not in free)
    return out


def _rate(lam, u, cap: float):
    return F.lit(cap) / (F.lit(1.0) + F.lit(cap - 1.0) * F.exp(-lam * u))


def _small(df: DataFrame, rows: int) -> DataFrame:
    """A table of counted size as the small side of a join: broadcast up to BROADCAST_ROWS rows, shuffled beyond."""
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def solve_tilts(hist: DataFrame, targets: list[float], sizes: list[float], cap: float, tol: float = 1e-9, most: int = 200) -> list[float]:
    """lambda per source; ``hist`` has sid, size, u and n.  Safeguarded Newton, all sources at once.

    Steps that leave the bracket become bisections, so ``most`` rounds are far beyond what doubles can need.
    """
    spark, k = hist.sparkSession, len(targets)
    lam, lo, hi = [0.0] * k, [None] * k, [None] * k
    todo = {s for s in range(k) if 0 < targets[s] < cap * sizes[s] * (1 - 1e-12)}
    for _ in range(most):
        if not todo:
            break
        at = spark.createDataFrame([(s, lam[s]) for s in sorted(todo)], "sid int, lam double")
        rate = _rate(F.col("lam"), F.col("u"), cap)
        mass = F.col("size") * F.col("n")
        got = {r.sid: (r.v, r.d) for r in hist.where(F.col("size") > 0).join(_small(at, len(todo)), "sid").groupBy("sid").agg(
            F.sum(mass * rate).alias("v"), F.sum(mass * F.col("u") * rate * (1 - rate / cap)).alias("d")).collect()}
        for s in sorted(todo):
            v, d = got[s]
            gap = v - targets[s]
            if abs(gap) <= tol * targets[s]:
                todo.discard(s)
                continue
            if gap < 0:
                lo[s] = lam[s]
            else:
                hi[s] = lam[s]
            step = lam[s] - gap / d if d > 0 else None
            if step is None or (lo[s] is not None and step <= lo[s]) or (hi[s] is not None and step >= hi[s]) or abs(step - lam[s]) > 4 + 2 * abs(lam[s]):
                if lo[s] is None:
                    step = hi[s] - 1 - abs(hi[s])
                elif hi[s] is None:
                    step = lo[s] + 1 + abs(lo[s])
                else:
                    step = (lo[s] + hi[s]) / 2
            if step == lam[s]:
                todo.discard(s)
            lam[s] = step
    return [float(f"{x:.7g}") for x in lam]


def mix_sources(docs: DataFrame, weights: tuple[float, ...] = (5, 2, 1), cap: int = 3, bucket_rows: int = 512, repair_rows: int = 64, carry: list[str] | None = None) -> DataFrame:
    """(doc_id, source, size, source_size, target, rate, copies, taken) of each document, and the columns of ``carry``.

    ``weights`` repeat over the sources in the order of their code points, null last.  ``cap``
    bounds copies and the targets (cap times the source's size).
    """
    spark = docs.sparkSession
    extra = {f"carry_{i}": c for i, c in enumerate(carry or [])}
    # rows that repeat an id are told apart by a number that is written once, here
    base = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), F.monotonically_increasing_id().alias("row"), *[F.col(c).alias(x) for x, c in extra.items()])
    base = materialize(base, "mix-sizes")
    hist = materialize(base.groupBy("source", "size").agg(F.count(F.lit(1)).alias("n")), "mix-hist")
    totals = hist.groupBy("source").agg(F.sum(F.col("size") * F.col("n")).alias("source_size"), F.sum("n").alias("n_docs"))
    rows = totals.orderBy(F.col("source").asc_nulls_last()).collect()
    sizes = [float(r.source_size) for r in rows]
    targets = water_fill(sizes, [float(weights[i % len(weights)]) for i in range(len(rows))], cap)
    mean = [s / r.n_docs if s else 1.0 for s, r in zip(sizes, rows, strict=True)]
    known = [(i, r.source, r.source_size, r.n_docs, targets[i], mean[i]) for i, r in enumerate(rows)]
    dim = spark.createDataFrame(known, "sid int, src string, source_size long, n_docs long, target double, mean double")
    named = F.col("source").eqNullSafe(F.col("src"))
    u = F.col("size") / F.col("mean")
    coded = materialize(hist.join(_small(dim, len(rows)), named).select("sid", "size", u.alias("u"), "n"), "mix-coded")
    lam = solve_tilts(coded, targets, sizes, cap)
    full = [t >= cap * s * (1 - 1e-12) for s, t in zip(sizes, targets, strict=True)]
    dim = spark.createDataFrame([(*k, x, f) for k, x, f in zip(known, lam, full, strict=True)], f"{dim.schema.simpleString()[7:-1].replace(':', ' ')}, lam double, full boolean")

    rate = F.when(F.col("full"), F.lit(float(cap))).when(F.col("target") <= 0, F.lit(0.0)).otherwise(_rate(F.col("lam"), u, cap))
    sized = base.join(_small(dim, len(rows)), named).select(
        "doc_id", "source", "size", "row", *extra, "sid", "source_size", "target", rate.alias("rate"),
        F.pmod(F.xxhash64("doc_id"), F.greatest(F.lit(1), F.ceil(F.col("n_docs") / bucket_rows))).alias("bucket"))
    # systematic rounding: within a bucket the running sum of fractions decides who is rounded up
    whole = F.floor("rate")
    part = F.col("rate") - whole
    w = Window.partitionBy("sid", "bucket").orderBy("size", F.xxhash64("doc_id", F.lit(7)), "doc_id", "row").rowsBetween(Window.unboundedPreceding, 0)
    shift = F.pmod(F.xxhash64("sid", "bucket"), F.lit(1_000_003)) / 1_000_003.0
    run = F.sum(part).over(w)
    copies = F.least(F.lit(cap).cast("long"), (whole + F.floor("run") - F.floor(F.col("run") - F.col("part"))).cast("long"))
    rounded = sized.withColumn("run", run + shift).withColumn("part", part).withColumn("copies", copies).drop("run", "part", "bucket")
    rounded = materialize(rounded, "mix-rounded")

    # what is left of each constraint goes to at most repair_rows documents per power of two of size
    octave = F.floor(F.log2(F.col("size").cast("double")))
    pick = Window.partitionBy("sid", "octave").orderBy(F.xxhash64("doc_id", F.lit(11)), "doc_id", "row")
    few = rounded.where("size > 0").select("sid", "doc_id", "row", "size", "copies", octave.alias("octave")).withColumn("rank", F.row_number().over(pick)).where(F.col("rank") <= repair_rows)
    cands = few.groupBy("sid").agg(F.sort_array(F.collect_list(F.struct("size", "doc_id", "row", "copies")), asc=False).alias("cands"))
    left = rounded.groupBy("sid").agg((F.max("target") - F.sum(F.col("copies") * F.col("size"))).alias("left"))

    start = F.struct(F.col("left").cast("double").alias("left"), F.expr("cast(array() as array<struct<row:bigint,delta:int>>)").alias("flips"))
    flips = left.join(cands, "sid").select(F.explode(F.aggregate("cands", start, lambda acc, x: _fold(acc, x, cap))["flips"]).alias("f"))
    flips = materialize(flips.select(F.col("f.row").alias("row"), F.col("f.delta").alias("delta")), "mix-flips")
    flips = _small(flips, flips.count())
    discard(base, hist, coded)
    out = rounded.join(flips, "row", "left").withColumn("copies", F.col("copies") + F.coalesce("delta", F.lit(0)))
    return out.select("doc_id", "source", "size", "source_size", "target", "rate", F.col("copies").cast("long").alias("copies"), (F.col("copies") * F.col("size")).cast("long").alias("taken"), *[F.col(x).alias(c) for x, c in extra.items()])


def _fold(acc, x, cap: int):
    """Take one more (or one fewer) copy of x where that brings the remainder nearer to zero."""
    more = (acc["left"] * 2 >= x["size"]) & (x["copies"] < cap)
    less = (acc["left"] * -2 >= x["size"]) & (x["copies"] >= 1)
    sign = F.when(more, F.lit(1)).when(less, F.lit(-1)).otherwise(F.lit(0))
    flip = F.array(F.struct(x["row"].alias("row"), sign.cast("int").alias("delta")))
    return F.struct(
        (acc["left"] - sign * x["size"]).cast("double").alias("left"),
        F.when(sign != 0, F.concat(acc["flips"], flip)).otherwise(acc["flips"]).alias("flips"))


def query(docs: DataFrame) -> DataFrame:
    return mix_sources(docs).select("doc_id", "size", "source_size", "target", "taken")
