"""N-gram Jaccard self join and its classes, exact at a threshold.

1. Texts with one and the same shingle set collapse to their smallest doc_id.
2. Sets are put in one global order: shingles that many texts hold (a bounded list, found by
   counting) come last, the others by hash.  Two sets with Jaccard >= t share a shingle within the
   first |S| - ceil(t |S|) + 1 of each, so only those prefixes are shuffled, as tile entries
   (shingle, size band, set, size, position).
3. A tile is one shingle's entries of one size band; bands are so wide that sets that link lie in one band or in neighbouring ones,
   so a tile also has the next band's sets as guests.  Its leader is a set that the others are first compared with alone, so that a
   tile of m near copies costs m comparisons, not m^2.  A comparison is bounded from above by sizes, then by
   hashed bitmaps (a bit that only one side has set is a shingle the other lacks); what passes is decided by an exact
   intersection of the sorted arrays.  Leaders travel once, their partners stream past them.
4. Sets that both link to the leader are in one class already.  Tiles with sets of two classes are dealt once more, with a short
   signature of each set, and their pairs of sets of different classes are bounded inside the task that holds the tile (or a block of it):
   first each set names only its nearest one of another class, and of its tile's largest class, which joins what links in numbers;
   then all pairs are named that the bounds leave open between the classes that remain, so no link that joins two classes is lost.
5. Classes are the connected components, by distributed min-label propagation that hooks roots.
6. Links are counted inside each class over all its pairs of sets, by exact bit columns of their shingles; a link with a
   set counts once for each of its copies.

Tiles of the HOT most frequent shingles are never gathered: their leaders are found while counting, as a list of fixed size that every task
gets, and their entries are dealt by set.  Any other shingle is in less than 1 / HOT of all that is counted.

Nothing is capped.  Cases: null and empty texts have an empty set and link with nothing; texts under
n words are one shingle; rows that repeat a doc_id have the classes of their own texts; a null doc_id has the smallest other id of its
class, or null; extra columns are ignored.
"""
from __future__ import annotations

import functools
import itertools
from collections.abc import Callable

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from runwise.llm import vec
from runwise.llm.common import arrow_map, discard, materialize, ship_code, text_bytes, text_chunks

CHUNK = 1 << 18
#: Shingles that are counted together in the search for frequent ones.
COUNTED = 1 << 20
#: A shingle is frequent once this many texts that are counted together hold it; the most
#: frequent LISTED of those are ordered last.  The list only sets an order, never what is compared.
FREQUENT_IN_BATCH, LISTED = 6, 1 << 17
#: Shingles whose tiles have their leaders listed.
HOT = 4096


def _sets(batch: pa.RecordBatch, n: int):
    for lo, hi in text_chunks(batch, "text", CHUNK):
        raw, off = text_bytes(batch, "text", lo, hi)
        yield lo, hi, vec.shingle_sets(raw, off, n)


def band_starts(percent: int) -> np.ndarray:
    """Smallest size of each band: sets whose sizes allow a link are in one band or in neighbouring ones."""
    out = [0, 1]
    while out[-1] < 1 << 40:
        out.append(out[-1] * 100 // percent + 1)
    return np.array(out, np.int64)


def set_prints(docs: DataFrame, n: int = 5) -> DataFrame:
    """(doc_id, print, n_shingles, f1, f2): hash of each text, size and 128-bit fingerprint of its shingle set."""

    def work(batch):
        for lo, hi, sets in _sets(batch, n):
            f = [(int(s.sum(dtype=np.uint64)), int(vec.mix64(s ^ np.uint64(0xA5A5A5A5A5A5A5A5)).sum(dtype=np.uint64))) if len(s) else (0, 0) for s in sets]
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id").slice(lo, hi - lo), batch.column("print").slice(lo, hi - lo), pa.array([len(s) for s in sets], pa.int64()),
                pa.array(np.array([a for a, _ in f], np.uint64).view(np.int64)), pa.array(np.array([b for _, b in f], np.uint64).view(np.int64))],
                ["doc_id", "print", "n_shingles", "f1", "f2"])

    return arrow_map(docs.select("doc_id", F.xxhash64("text").alias("print"), "text"), work, "doc_id long, print long, n_shingles long, f1 long, f2 long")


#: Up to so many ids are sent to all tasks as the small side of a join; more meet the other side by a shuffled join.
JOINED = 1 << 21


def plain_ids(prints: DataFrame) -> int:
    """Bits of the largest id where each row has an id of its own, so that it can stand for its set; 0 where one is null, negative or repeated."""
    ids = prints.groupBy("doc_id").agg(F.count(F.lit(1)).alias("k")).agg(F.max("k"), F.max(F.col("doc_id").isNull()), F.min("doc_id"), F.max("doc_id")).first()
    return max(1, ids[3].bit_length()) if ids[0] == 1 and not ids[1] and ids[2] >= 0 else 0


def set_number(bits: int) -> Column:
    """Number, of so many bits, of the set of a plain doc_id: one to one, but in no order of ids, as smallest numbers lead tiles."""
    return F.expr(f"cast(cast(doc_id as decimal(19, 0)) * {int(0.6180339887498949 * (1 << bits)) | 1}BD % {1 << bits}BD as bigint)")


def distinct_sets(prints: DataFrame, plain: int = 0) -> DataFrame:
    """(sid, f1, f2, n_shingles, rep, copies, own_id, own_print): each non-empty set, its smallest doc_id and a text that has it.

    sid numbers the sets; it is made from the smallest doc_id where ids are plain.
    """
    sets = prints.where("n_shingles > 0").groupBy("f1", "f2", "n_shingles").agg(
        F.min("doc_id").alias("rep"), F.count(F.lit(1)).alias("copies"), F.min(F.struct("doc_id", "print")).alias("own"))
    own = sets.withColumn("doc_id", F.col("own.doc_id"))
    numbered = own.select((set_number(plain) if plain else F.monotonically_increasing_id()).alias("sid"), "f1", "f2", "n_shingles", "rep", "copies", F.col("doc_id").alias("own_id"), F.col("own.print").alias("own_print"))
    return materialize(numbered, "nj-groups")


def representatives(docs: DataFrame, prints: DataFrame, groups: DataFrame, plain: int = 0) -> DataFrame:
    """(doc_id, text): one text of each distinct set, under the set's number.

    Where ids are plain, the rows to be left out (copies and empty sets) are sent to all tasks, and docs are read again in place of
    shuffling and writing their texts.
    """
    if plain:
        others = materialize(prints.select("doc_id").join(groups.select(F.col("own_id").alias("doc_id")), "doc_id", "left_anti"), "nj-others")
        if others.count() <= JOINED:
            out = docs.join(F.broadcast(others), "doc_id", "left_anti").select(set_number(plain).alias("doc_id"), "text")
            out._runwise_path = others._runwise_path
            return out
        discard(others, sweep=False)
    own = groups.select("sid", "own_id", "own_print")
    out = docs.join(own, F.col("doc_id").eqNullSafe(F.col("own_id")) & (F.xxhash64("text") == F.col("own_print"))).select(F.col("sid").alias("doc_id"), "text")
    again = prints.where("n_shingles > 0").groupBy("doc_id", "print").agg(F.count(F.lit(1)).alias("k")).where("k > 1").limit(1).count()
    return materialize(out.dropDuplicates(["doc_id"]) if again else out, "nj-reps")


def frequent_shingles(docs: DataFrame, percent: int = 80, n: int = 5) -> tuple[np.ndarray, dict[str, np.ndarray]]:
    """Hashes of shingles that many texts hold, rarest first, at most LISTED; and the leaders of the HOT most frequent ones' tiles.

    A leader is the smallest doc_id among the sets of a shingle and a size band that were counted.
    """
    starts = band_starts(percent)

    def counted(held, ids, sizes):
        h = np.concatenate(held)
        who = np.repeat(np.arange(len(held)), [len(s) for s in held])
        order = np.argsort(h, kind="stable")
        h, who = h[order], who[order]
        edge = np.flatnonzero(np.concatenate([[True], h[1:] != h[:-1]]))
        count = np.diff(np.append(edge, len(h)))
        often = np.repeat(count >= FREQUENT_IN_BATCH, count)
        h, who = h[often], who[often]
        size, who = np.array(sizes, np.int64)[who], np.array(ids, np.int64)[who]
        band = np.searchsorted(starts, size, "right") - 1
        order = np.lexsort((who, band, h))
        h, band, who, size = h[order], band[order], who[order], size[order]
        edge = np.flatnonzero(np.concatenate([[True], (h[1:] != h[:-1]) | (band[1:] != band[:-1])])) if len(h) else np.zeros(0, np.int64)
        return pa.RecordBatch.from_arrays([
            pa.array(h[edge].view(np.int64)), pa.array(band[edge].astype(np.int32)), pa.array(np.diff(np.append(edge, len(h)))), pa.array(who[edge]), pa.array(size[edge])], ["h", "band", "c", "leader", "lsize"])

    def work(batch):
        held, ids, size = [], [], 0
        every = batch.column("doc_id").to_numpy(zero_copy_only=False)
        for lo, hi, sets in _sets(batch, n):
            held += sets
            ids += every[lo:hi].tolist()
            size += sum(map(len, sets))
            if size >= COUNTED:
                yield counted(held, ids, [len(s) for s in held])
                held, ids, size = [], [], 0
        if held:
            yield counted(held, ids, [len(s) for s in held])

    found = arrow_map(docs.select("doc_id", "text"), work, "h long, band int, c long, leader long, lsize long")
    found = found.groupBy("h", "band").agg(F.sum("c").alias("c"), F.min(F.struct("leader", "lsize")).alias("l"))
    found = materialize(found, "nj-counts")
    rows = found.groupBy("h").agg(F.sum("c").alias("c")).orderBy(F.desc("c"), "h").limit(LISTED).toPandas()
    top = found.sparkSession.createDataFrame(rows[["h"]].head(HOT), "h long")
    lead = found.join(F.broadcast(top), "h", "left_semi").select("h", "band", "l.leader", "l.lsize").toPandas().sort_values(["h", "band"])
    discard(found)
    hot = {c: lead[c].to_numpy(np.int64) for c in ("h", "band", "leader", "lsize")}
    return rows["h"].to_numpy(np.int64).view(np.uint64)[::-1].copy(), hot


def prefix_length(size: int, percent: int) -> int:
    return size - -(-percent * size // 100) + 1


_TILE = "h long, band int, id long, size int, pos int, leader long, lsize int, guest boolean"
_ROW = ["h", "band", "id", "size", "pos", "leader", "lsize", "guest"]
_KIND = (np.int64, np.int32, np.int64, np.int32, np.int32, np.int64, np.int32, np.bool_)


def _tile_rows(cols) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(np.asarray(c).astype(k)) for c, k in zip(cols, _KIND, strict=True)], _ROW)


def tile_entries(reps: DataFrame, frequent: np.ndarray, hot: dict[str, np.ndarray], percent: int = 80, n: int = 5) -> DataFrame:
    """Tile rows of the prefix of each set in the global order; leader is -1 but in the listed tiles, which are complete."""
    by_hash = np.sort(frequent)
    order = np.argsort(frequent, kind="stable")  # place in the list of each hash, by hash
    shared = reps.sparkSession.sparkContext.broadcast((by_hash, order, hot))
    starts = band_starts(percent)

    def listed(h, band, i, size, pos, hot, names):
        """Rows of listed tiles: each set at home, and as a guest of the band below.

        A band that counting did not see has the leader of the shingle's next band; any set will do for a leader.
        """
        spot = np.searchsorted(names, h)
        table = np.searchsorted(names, hot["h"]) * 256 + hot["band"]
        for guest in (0, 1):
            k = np.minimum(np.searchsorted(table, spot * 256 + band - guest), len(table) - 1)
            k = np.where(table[k] // 256 == spot, k, k - 1)
            lead = hot["leader"][k]
            keep = (lead != i) & (band > guest)
            yield _tile_rows((h[keep], band[keep] - guest, i[keep], size[keep], pos[keep], lead[keep], hot["lsize"][k][keep], np.full(keep.sum(), bool(guest))))

    def work(batch):
        keys, place, hot = shared.value
        names = np.unique(hot["h"])
        ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
        for lo, _, sets in _sets(batch, n):
            hs, di, sz, ps = [], [], [], []
            for k, s in enumerate(sets):
                if not len(s):
                    continue
                p = prefix_length(len(s), percent)
                if len(keys):
                    at = np.minimum(np.searchsorted(keys, s), len(keys) - 1)
                    common = keys[at] == s
                    if common.any():
                        rare = s[~common]
                        if len(rare) < p:
                            often = s[common][np.argsort(place[at[common]], kind="stable")]
                            rare = np.concatenate([rare, often])
                        s = rare
                take = s[:p]
                hs.append(take)
                di.append(np.full(len(take), ids[lo + k], np.int64))
                sz.append(np.full(len(take), len(sets[k]), np.int64))
                ps.append(np.arange(len(take), dtype=np.int64))
            if not hs:
                continue
            h, i, size, pos = np.concatenate(hs).view(np.int64), np.concatenate(di), np.concatenate(sz), np.concatenate(ps)
            band = np.searchsorted(starts, size, "right") - 1
            if len(names):
                is_hot = names[np.minimum(np.searchsorted(names, h), len(names) - 1)] == h
                yield from listed(*(x[is_hot] for x in (h, band, i, size, pos)), hot, names)
                h, band, i, size, pos = (x[~is_hot] for x in (h, band, i, size, pos))
            yield _tile_rows((h, band, i, size, pos, np.full(len(h), -1), np.zeros(len(h)), np.zeros(len(h), bool)))

    return arrow_map(reps.select("doc_id", "text"), work, _TILE)


def shared_tiles(entries: DataFrame, percent: int = 80) -> DataFrame:
    """Tile rows with their leaders: every set of a tile but its leader, at home and as a guest of the band below.

    Entries are dealt by shingle and sorted by band and id once; one forward pass over each partition finds the tiles, holding
    two tiles' leaders and sizes, so a tile is never gathered.  Rows that have a leader already pass, dealt by set.
    """

    def scan(batches):
        cur = prev = None  # (shingle, band, leader, leader's size, largest size) of the open tile and of the one before
        none = (0, -9, 0, 0, 0)
        for b in batches:
            if not b.num_rows:
                continue
            ready = np.asarray(b.column("leader")) >= 0
            if ready.any():
                yield b.filter(pa.array(ready))
                b = b.filter(pa.array(~ready))
                if not b.num_rows:
                    continue
            h, band, i, size, pos = (np.asarray(b.column(c)) for c in ("h", "band", "id", "size", "pos"))
            goes_on = cur is not None and (h[0], band[0]) == cur[:2]
            new = np.concatenate([[not goes_on], (h[1:] != h[:-1]) | (band[1:] != band[:-1])])
            start, tile = np.flatnonzero(new), np.cumsum(new)  # tile 0 is the one open before
            most = np.maximum.reduceat(size, start) if len(start) else np.zeros(0, size.dtype)
            c, p = cur or none, prev or none
            if goes_on:
                c = (*c[:4], max(c[4], int(size[tile == 0].max())))
            th, tb, tl, ts, tm = (np.concatenate([[before, now], x]) for before, now, x in zip(p, c, (h[start], band[start], i[start], size[start], most), strict=True))
            t = tile + 1
            member = np.ones(len(h), bool)
            member[start] = False
            below = (th[t - 1] == h) & (tb[t - 1] == band - 1) & (size.astype(np.int64) * percent <= 100 * tm[t - 1].astype(np.int64))
            for rows, at, guest in ((member, t, False), (below, t - 1, True)):
                if rows.any():
                    at = at[rows]
                    yield _tile_rows((h[rows], tb[at], i[rows], size[rows], pos[rows], tl[at], ts[at], np.full(len(at), guest)))
            prev, cur = (tuple(int(x[k]) for x in (th, tb, tl, ts, tm)) for k in (-2, -1))

    ship_code(entries.sparkSession)
    key = F.when(F.col("leader") < 0, F.col("h")).otherwise(F.xxhash64("h", "id"))
    return entries.repartition(key).sortWithinPartitions("h", "band", "id").mapInArrow(scan, _TILE)


def bitmap_words(size: int) -> int:
    """Words of a set's bitmap: a power of two with four bits a shingle or more, so that bitmaps of large sets are not full either."""
    return max(8, 1 << (-(-size // 16) - 1).bit_length())


#: Words of a set's signature: a bitmap of one length for sets of all sizes, to be compared inside tiles.
SIGNATURE = 16


def set_bitmaps(docs: DataFrame, n: int = 5) -> DataFrame:
    """(id, v, s): bitmap of each text's shingle set, and its signature."""

    def packed(sets, words):
        off = np.concatenate([[0], np.cumsum(words)])
        at = np.concatenate([(s & np.uint64(w * 64 - 1)).astype(np.int64) + a * 64 for s, w, a in zip(sets, words.tolist(), off.tolist(), strict=False)])
        bits = np.zeros(off[-1] * 64, bool)
        bits[at] = True
        return off.astype(np.int32), np.packbits(bits)

    def work(batch):
        for lo, hi, sets in _sets(batch, n):
            off, bits = packed(sets, np.array([bitmap_words(len(s)) for s in sets], np.int64))
            ends, marks = packed(sets, np.full(len(sets), SIGNATURE, np.int64))
            s = pa.Array.from_buffers(pa.binary(), len(sets), [None, pa.py_buffer((ends * 8).astype(np.int32)), pa.py_buffer(marks)])
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.ListArray.from_arrays(off, bits.view(np.int64)), s], ["id", "v", "s"])

    return arrow_map(docs.select("doc_id", "text"), work, "id long, v array<long>, s binary")


#: Up to so many ids of sets are sent to all tasks; more meet the texts by a shuffled join.
NAMED = 1 << 22


def set_arrays(docs: DataFrame, ids: DataFrame, n: int = 5) -> DataFrame:
    """(id, v): sorted array of each text's shingles, of the texts with these ids (doc_id)."""
    named = None
    if ids.count() <= NAMED:
        named = docs.sparkSession.sparkContext.broadcast(np.sort(ids.toArrow().column("doc_id").to_numpy()))
    else:
        docs = docs.join(ids, "doc_id", "left_semi")

    def work(batch):
        if named is not None:
            own = batch.column("doc_id").to_numpy()
            at = np.minimum(np.searchsorted(named.value, own), max(0, len(named.value) - 1))
            batch = batch.filter(pa.array(named.value[at] == own if len(named.value) else np.zeros(len(own), bool)))
        for lo, hi, sets in _sets(batch, n):
            off = np.zeros(len(sets) + 1, np.int32)
            np.cumsum([len(s) for s in sets], out=off[1:])
            items = np.concatenate([np.sort(s.view(np.int64)) for s in sets]) if sets else np.zeros(0, np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), pa.ListArray.from_arrays(off, items)], ["id", "v"])

    return arrow_map(docs.select("doc_id", "text"), work, "id long, v array<long>")


#: Partners of a leader that stream past one copy of it.
PARTNERS = 4096


def past_leaders(pairs: DataFrame, values: DataFrame, found: Callable[[np.ndarray, np.ndarray, np.ndarray], np.ndarray]) -> DataFrame:
    """(a, na, b, nb, found) of pairs (a, na, b, nb): a number from the values (id, v) of both sides.

    A leader a is sent once for up to PARTNERS partners b, which are dealt by leader and hash and stream past it.  ``found`` gets the
    leader's v, the partners' v end to end and their offsets.
    """
    many = pairs.groupBy("a").agg(F.max("na").alias("n"), F.ceil(F.count(F.lit(1)) / F.lit(PARTNERS)).cast("int").alias("parts"))
    v = lambda side: values.select(F.col("id").alias(side), "v")
    no = F.lit(None).cast("long")
    led = many.join(v("a"), "a").select("a", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), no.alias("b"), F.col("n").cast("long").alias("n"), "v")
    # the count of most leaders' parts is 1; others' are spread by hash
    dealt = pairs.join(many.where("parts > 1").select("a", "parts"), "a", "left").withColumn("part", F.coalesce(F.pmod(F.xxhash64("b"), F.col("parts")).cast("int"), F.lit(0)))
    led = led.unionByName(dealt.join(v("b"), "b").select("a", "part", "b", F.col("nb").cast("long").alias("n"), "v"))

    def scan(batches):
        lead = None
        for batch in batches:
            if not batch.num_rows:
                continue
            a, part, b, n = (batch.column(c) for c in ("a", "part", "b", "n"))
            is_lead = np.asarray(b.is_null())
            a, n = np.asarray(a), np.asarray(n)
            col = batch.column("v")
            off, flat = col.offsets.to_numpy(), col.values.to_numpy()
            cuts = np.unique(np.concatenate([[0], np.flatnonzero(is_lead), [len(a)]]))
            for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
                if is_lead[lo]:
                    lead = (n[lo], flat[off[lo]:off[lo + 1]].copy())
                    lo += 1
                if lo < hi:
                    got = found(lead[1], flat[off[lo]:off[hi]], off[lo:hi + 1] - off[lo])
                    yield pa.RecordBatch.from_arrays([
                        pa.array(a[lo:hi]), pa.array(np.full(hi - lo, lead[0])), b.slice(lo, hi - lo).cast(pa.int64()), pa.array(n[lo:hi]), pa.array(got.astype(np.int64))], ["a", "na", "b", "nb", "found"])

    ship_code(pairs.sparkSession)
    rows = led.repartition("a", "part").sortWithinPartitions("a", "part", F.col("b").asc_nulls_first())
    return rows.mapInArrow(scan, "a long, na long, b long, nb long, found long")


def only_named(values: DataFrame, pairs: DataFrame) -> DataFrame:
    """The values (id, v) of sets in the pairs, where these are so few that their ids can go to all tasks; else all values."""
    ids = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    return values.join(F.broadcast(ids), "id", "left_semi") if ids.count() <= JOINED else values


def _fewer(lead: np.ndarray, flat: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Bits set in one bitmap alone, of the leader and of each partner: so many shingles at least the other lacks.  Packed in one number.

    The longer of two bitmaps is folded to the length of the shorter.
    """
    own, flat, folded = lead.view(np.uint64), flat.view(np.uint64), {}

    def fold(x, m):
        return np.bitwise_or.reduce(x.reshape(-1, m), axis=0) if len(x) > m else x

    out = np.zeros(len(off) - 1, np.int64)
    for k, (lo, hi) in enumerate(zip(off[:-1], off[1:], strict=True)):
        m = min(len(own), hi - lo)
        if m not in folded:
            folded[m] = fold(own, m)
        a, b = folded[m], fold(flat[lo:hi], m)
        out[k] = (int(np.bitwise_count(a & ~b).sum(dtype=np.int64)) << 32) | int(np.bitwise_count(b & ~a).sum(dtype=np.int64))
    return out


def _shared(lead: np.ndarray, flat: np.ndarray, off: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of sorted arrays."""
    at = np.searchsorted(lead, flat)
    hit = np.concatenate([[0], np.cumsum(lead[np.minimum(at, len(lead) - 1)] == flat)])
    return hit[off[1:]] - hit[off[:-1]]


def exact_overlaps(pairs: DataFrame, docs: DataFrame, bits: DataFrame, percent: int, n: int = 5, tag: str = "") -> tuple[DataFrame, DataFrame]:
    """(a, b, same, total) of the pairs (a, na, b, nb) that bounds do not show to be under percent.

    Bitmaps (id, v) go first; only sets of pairs that pass them are made and sent.  Second result: (id, v) of those sets.
    """
    at = past_leaders(pairs, bits, _fewer)
    most = F.least(F.col("na") - F.shiftright("found", 32), F.col("nb") - F.col("found").bitwiseAND(F.lit((1 << 32) - 1)))
    left = materialize(at.where((100 + percent) * most >= percent * (F.col("na") + F.col("nb"))).select("a", "na", "b", "nb"), f"nj-bounded{tag}")
    ids = left.select(F.col("a").alias("doc_id")).unionByName(left.select(F.col("b").alias("doc_id"))).distinct()
    sets = materialize(set_arrays(docs, ids, n), f"nj-sets{tag}")
    out = materialize(past_leaders(left, sets, _shared).select("a", "b", F.col("found").alias("same"), (F.col("na") + F.col("nb")).alias("total")), f"nj-scored{tag}")
    discard(left)
    return out, sets


#: A class, or a block of one, of at most so many sets and shingles is counted in one task.
BLOCK_SETS, BLOCK_ITEMS = 512, 1 << 18
#: Shingles whose columns are compared together, as bits.
COLUMNS = 4096


def linked_weights(ids: np.ndarray, sizes: np.ndarray, copies: np.ndarray, left: np.ndarray, right: np.ndarray, items: list[np.ndarray], percent: int) -> np.ndarray:
    """Copies that each set links to, over the pairs of a left and a right set; a set is never paired with itself."""
    flat, inv, n = np.unique(np.concatenate(items), return_inverse=True, return_counts=True)
    place = np.cumsum(n > 1) - 1  # shingles of one set alone count for no pair
    width = int((n > 1).sum())
    row = np.repeat(np.arange(len(items)), [len(s) for s in items])
    shared = n[inv] > 1
    row, col = row[shared], place[inv[shared]]
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    same = np.zeros((int(left.sum()), int(right.sum())), np.int64)
    for lo in range(0, width, COLUMNS):
        a, b = np.searchsorted(col, [lo, lo + COLUMNS])
        held = np.zeros((len(items), COLUMNS), bool)
        held[row[a:b], col[a:b] - lo] = True
        bits = np.packbits(held, axis=1).view(np.uint64)
        facing = bits[right]
        for k, own in enumerate(bits[left]):
            same[k] += np.bitwise_count(facing & own).sum(1, dtype=np.int64)
    link = 100 * same >= percent * (sizes[left][:, None] + sizes[right][None, :] - same)
    link &= ids[left][:, None] != ids[right][None, :]
    out = np.zeros(len(ids), np.int64)
    out[left] += link @ copies[right]
    if not np.array_equal(left, right):
        out[right] += link.T @ copies[left]
    return out


def class_links(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """(id, deg): linked documents of other sets, for each set of the classes in members (id, label, size, copies).

    All pairs of a class are looked at, each once: a class, if large, is dealt by size (in steps of more than a link can
    span, so that only neighbouring steps can link) and hash into blocks, and each two blocks that can link meet in one task.
    """
    step = F.floor(F.log(F.col("size")) / F.log(F.lit(101 / percent))).cast("int")
    whole = members.groupBy("label").agg(F.count(F.lit(1)).alias("k"), F.sum("size").alias("held"))
    small = (F.col("k") <= BLOCK_SETS) & (F.col("held") <= BLOCK_ITEMS)
    placed = members.join(whole, "label").select("id", "label", "size", "copies", F.when(small, -2).otherwise(step).alias("step"))
    many = F.greatest(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK_SETS)), F.ceil(F.sum("size") / F.lit(BLOCK_ITEMS))).cast("int")
    dealt = materialize(placed.groupBy("label", "step").agg(many.alias("blocks")), "nj-dealt")
    at = placed.join(dealt, ["label", "step"])
    for d, name in ((-1, "below"), (1, "above")):
        at = at.join(dealt.select("label", (F.col("step") - d).alias("step"), F.col("blocks").alias(name)), ["label", "step"], "left")
    block = F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int")
    meet = F.expr("""concat(
        transform(sequence(0, blocks - 1), j -> struct(step as s1, least(block, j) as k1, step as s2, greatest(block, j) as k2, block <= j as lhs, block >= j as rhs)),
        if(above is null, array(), transform(sequence(0, coalesce(above, 1) - 1), j -> struct(step as s1, block as k1, step + 1 as s2, j as k2, true as lhs, false as rhs))),
        if(below is null, array(), transform(sequence(0, coalesce(below, 1) - 1), j -> struct(step - 1 as s1, j as k1, step as s2, block as k2, false as lhs, true as rhs))))""")
    rows = sets.join(at.withColumn("block", block), "id").select("id", "label", "size", "copies", "v", F.explode(meet).alias("m"))
    rows = rows.select("label", "m.*", "id", "size", "copies", "v")

    def work(table: pa.Table) -> pa.Table:
        get = lambda c: table.column(c).to_numpy()
        items = table.column("v").combine_chunks()
        off, flat = items.offsets.to_numpy(), items.values.to_numpy()
        each = [flat[a:b] for a, b in zip(off[:-1], off[1:], strict=True)]
        deg = linked_weights(get("id"), get("size"), get("copies"), get("lhs"), get("rhs"), each, percent)
        return pa.table({"id": table.column("id"), "deg": pa.array(deg, pa.int64())})

    return rows.groupBy("label", "s1", "k1", "s2", "k2").applyInArrow(work, "id long, deg long").groupBy("id").agg(F.sum("deg").alias("deg"))


def components(nodes: DataFrame, edges: DataFrame, start: DataFrame | None = None) -> DataFrame:
    """(id, label): smallest id reachable over the edges (a, b); by label propagation with hooks and shortcuts.

    Each node's smallest label among its neighbours goes to the node and to the node that its own label names, so whole
    trees of labels move at once and rounds grow with the logarithm of a class, however its ids lie; rounds end when no label moves.
    start: (id, label) of each node, the result of an earlier search, to go on from; its edges need not be given again.
    Labels and neighbours grow with the corpus, so they meet by shuffled joins at every size; the hashed side has one row an id.
    """
    both = materialize(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "cc-edges")
    table = None if start is not None else materialize(nodes.select("id", F.col("id").alias("next")), "cc-0")
    label = start if start is not None else table.select("id", F.col("next").alias("label"))
    for k in itertools.count(1):
        near = both.join(label.select(F.col("id").alias("b"), "label").hint("shuffle_hash"), "b").groupBy("a").agg(F.min("label").alias("near"))
        own = label.join(near.hint("shuffle_hash"), label["id"] == near["a"]).where("near < label")
        hook = own.select(F.explode(F.array("id", "label")).alias("a"), "near").groupBy("a").agg(F.min("near").alias("near"))
        stepped = label.join(hook.hint("shuffle_hash"), label["id"] == hook["a"], "left").select("id", "label", F.least("label", F.coalesce("near", "label")).alias("next"))
        jump = label.select(F.col("id").alias("next"), F.col("label").alias("jump"))
        moved = stepped.join(jump.hint("shuffle_hash"), "next", "left").select("id", "label", F.least("next", F.coalesce("jump", "next")).alias("next"))
        moved = materialize(moved, f"cc-{k}")
        if table is not None:
            discard(table, sweep=False)
        changed = moved.where("next <> label").limit(1).count()
        table, label = moved, moved.select("id", F.col("next").alias("label"))
        if not changed:
            discard(both)
            label._runwise_path = table._runwise_path
            return label


#: Rounds in which each set of a tile names its nearest sets only; sets of a tile, or of a block of one, that are compared with another
#: block in one task; pairs that are looked at together.
ROUNDS, TILE_SETS, TOGETHER = 1, 512, 1 << 19


def split_tiles(member: DataFrame, label: DataFrame) -> DataFrame:
    """Rows (h, band, id, size, pos, guest, label, k) of the tiles, k sets each, with sets of two classes, one of them at home."""
    member = member.select("h", "band", "id", "size", "pos", "guest").join(label, "id")
    split = member.groupBy("h", "band").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min("guest").alias("guests"), F.count(F.lit(1)).alias("k"))
    return member.join(split.where("lo < hi and not guests").select("h", "band", "k"), ["h", "band"])


def _best(row: np.ndarray, score: np.ndarray) -> np.ndarray:
    """Index of the highest score of each row."""
    order = np.lexsort((-score, row))
    return order[np.concatenate([[True], row[order][1:] != row[order][:-1]])] if len(row) else order


def tile_pairs(cell, label, size, pos, guest, block, alone, sig, percent: int, nearest: bool) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of rows of a cell (rows of one cell stand together) whose sets are of different classes and can link by sizes, places and signatures.

    Where a cell is two blocks, not alone, a pair has a row of each.  nearest: only each row's best by that bound, of all other classes
    and of its cell's largest class.
    """
    edge = np.flatnonzero(np.concatenate([[True], cell[1:] != cell[:-1]]))
    end = np.repeat(np.append(edge[1:], len(cell)), np.diff(np.append(edge, len(cell))))
    k = end - np.arange(len(cell)) - 1
    i = np.repeat(np.arange(len(cell)), k)
    j = np.arange(len(i)) - np.repeat(np.cumsum(k) - k, k) + i + 1
    ok = (label[i] != label[j]) & ~(guest[i] & guest[j]) & (alone[i] | (block[i] != block[j]))
    i, j = i[ok], j[ok]
    x, y = size[i], size[j]
    ahead = np.minimum(x - pos[i], y - pos[j])  # shingles from here on
    ok = (x * 100 >= y * percent) & (y * 100 >= x * percent) & ((100 + percent) * ahead >= percent * (x + y))
    i, j = i[ok], j[ok]
    most = np.empty(len(i), np.int64)
    for lo in range(0, len(i), 1 << 16):
        a, b = i[lo:lo + (1 << 16)], j[lo:lo + (1 << 16)]
        u, v = sig[a], sig[b]
        most[lo:lo + (1 << 16)] = np.minimum(size[a] - np.bitwise_count(u & ~v).sum(1, dtype=np.int64), size[b] - np.bitwise_count(v & ~u).sum(1, dtype=np.int64))
    ok = (100 + percent) * most >= percent * (size[i] + size[j])
    i, j, most = i[ok], j[ok], most[ok]
    if nearest and len(i):
        row, other = np.concatenate([i, j]), np.concatenate([j, i])
        score = np.tile(most / (size[i] + size[j] - most), 2)
        own = np.cumsum(np.isin(np.arange(len(cell)), edge)) - 1  # cells by number
        order = np.lexsort((label, own))
        run = np.flatnonzero(np.concatenate([[True], (own[order][1:] != own[order][:-1]) | (label[order][1:] != label[order][:-1])]))
        first = run[_best(own[order][run], np.diff(np.append(run, len(cell))))]
        largest = label[order][first]  # of each cell
        picked = np.flatnonzero(label[other] == largest[own[row]])
        take = np.unique(np.concatenate([_best(row, score), picked[_best(row[picked], score[picked])]])) % len(i)
        take = np.unique(take)
        i, j = i[take], j[take]
    return i, j


def crossing_pairs(member: DataFrame, bits: DataFrame, percent: int, nearest: bool) -> DataFrame:
    """(a, na, b, nb): pairs of sets of different classes in the tiles of split_tiles that bounds leave open, or the nearest of them.

    A tile of more than TILE_SETS rows is dealt by hash into blocks, and each two blocks meet in one task.
    """
    parts = F.ceil(F.col("k") / F.lit(TILE_SETS)).cast("int")
    block = F.pmod(F.xxhash64("id"), F.col("parts")).cast("int")
    rows = member.withColumn("parts", parts).withColumn("block", block).withColumn("with", F.explode(F.expr("sequence(0, parts - 1)")))
    rows = rows.join(bits.select("id", "s"), "id").select("h", "band", F.least("block", "with").alias("p"), F.greatest("block", "with").alias("q"), "block", "id", "size", "pos", "guest", "label", "s")

    def named(held):
        h, band, p, q, block, i, size, pos, guest, label = held[:10]
        cell = np.cumsum(np.concatenate([[0], (h[1:] != h[:-1]) | (band[1:] != band[:-1]) | (p[1:] != p[:-1]) | (q[1:] != q[:-1])]))
        count = np.bincount(cell)
        group = (np.cumsum(count * (count - 1) // 2) // TOGETHER)[cell]
        cuts = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1], [True]]))
        for lo, hi in zip(cuts[:-1], cuts[1:], strict=True):
            r = slice(lo, hi)
            x, y = tile_pairs(cell[r], label[r], size[r].astype(np.int64), pos[r].astype(np.int64), guest[r], block[r], (p == q)[r], held[10][r], percent, nearest)
            x, y = x + lo, y + lo
            swap = i[x] > i[y]
            x, y = np.where(swap, y, x), np.where(swap, x, y)
            _, once = np.unique(np.stack([i[x], i[y]]), axis=1, return_index=True) if len(x) else (None, x)
            x, y = x[once], y[once]
            yield pa.RecordBatch.from_arrays([pa.array(c.astype(np.int64)) for c in (i[x], size[x], i[y], size[y])], ["a", "na", "b", "nb"])

    def scan(batches):
        held = None  # rows of the cell that goes on in the next batch
        for b in batches:
            if not b.num_rows:
                continue
            s = b.column("s").cast(pa.large_binary())
            off = np.frombuffer(s.buffers()[1], np.int64, len(s) + 1, s.offset * 8)
            now = [np.asarray(b.column(c)) for c in ("h", "band", "p", "q", "block", "id", "size", "pos", "guest", "label")]
            now.append(np.frombuffer(s.buffers()[2], np.uint8)[off[0]:off[-1]].view(np.uint64).reshape(len(s), SIGNATURE))
            held = now if held is None else [np.concatenate([x, y]) for x, y in zip(held, now, strict=True)]
            h, band, p, q = held[:4]
            last = np.flatnonzero((h != h[-1]) | (band != band[-1]) | (p != p[-1]) | (q != q[-1]))
            whole = int(last[-1]) + 1 if len(last) else 0
            if whole:
                yield from named([x[:whole] for x in held])
                held = [x[whole:].copy() for x in held]
        if held is not None:
            yield from named(held)

    ship_code(member.sparkSession)
    rows = rows.repartition("h", "band", "p", "q").sortWithinPartitions("h", "band", "p", "q")
    return rows.mapInArrow(scan, "a long, na long, b long, nb long").distinct()


def near_duplicates(docs: DataFrame, percent: int = 80, n: int = 5, links: bool = True) -> DataFrame:
    """(doc_id, n_shingles, component_id, n_links, print) of each document; print is its text's hash.

    Documents link when 100 * |intersection| >= percent * |union| of their shingle sets.
    docs are read several times, so a costly table should be written first.
    component_id is the smallest doc_id reachable over links; n_links counts all documents that the
    document links with, those of the same set included, and is left out where ``links`` is false.
    """
    docs = docs.select("doc_id", "text")
    prints = materialize(set_prints(docs, n), "nj-prints")
    plain = plain_ids(prints)
    groups = distinct_sets(prints, plain)
    reps = representatives(docs, prints, groups, plain)
    frequent, hot = frequent_shingles(reps, percent, n)
    shared = materialize(shared_tiles(tile_entries(reps, frequent, hot, percent, n), percent), "nj-tiles")

    bits = materialize(set_bitmaps(reps, n), "nj-bits")

    # leaders first
    near_size = f"100 * least(size, lsize) >= {percent} * greatest(size, lsize)"
    star = materialize(shared.where(near_size).select(F.col("leader").alias("a"), F.col("lsize").cast("long").alias("na"), F.col("id").alias("b"), F.col("size").cast("long").alias("nb")).distinct(), "nj-star")
    scored, sets = exact_overlaps(star, reps, bits, percent, n)
    linked = f"100 * same >= {percent} * (total - same)"
    edges = materialize(scored.where(linked).select("a", "b"), "nj-first-edges")
    nodes = groups.select(F.col("sid").alias("id"))
    label = components(nodes, edges)
    discard(edges)

    # pairs of a tile between classes so far: the nearest, then all that are left open
    member = materialize(split_tiles(shared, label), "nj-members")
    discard(shared, scored)
    held, tried = [sets], [star]
    for turn in range(ROUNDS + 1):
        if turn:
            first, member = member, materialize(split_tiles(member, label), "nj-members")
            discard(first)
        known = functools.reduce(DataFrame.unionByName, tried).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
        opened = materialize(crossing_pairs(member, bits, percent, turn < ROUNDS).join(known, ["a", "b"], "left_anti"), f"nj-open{turn}")
        if not opened.limit(1).count():
            discard(opened)
            break
        more, found = exact_overlaps(opened, reps, only_named(bits, opened), percent, n, f"-{turn}")
        edges = materialize(more.where(linked).select("a", "b"), f"nj-edges-{turn}")
        if edges.limit(1).count():
            first, label = label, components(nodes, edges, start=label)
            discard(first)
        discard(more, edges)
        held.append(found)
        tried.append(opened)
    discard(member, bits, reps, *tried)
    of_set = materialize(groups.join(label, groups["sid"] == label["id"]).drop("own_id", "own_print"), "nj-labelled")
    discard(label, groups, sweep=False)
    whole = of_set.groupBy("label").agg(F.min("rep").alias("least"), F.count(F.lit(1)).alias("k")).where("k > 1")
    if links:
        # every set of a class has an edge, so its shingles have been sent before
        members = of_set.select("id", "label", F.col("n_shingles").alias("size"), "copies").join(whole.select("label"), "label", "left_semi")
        members = materialize(members, "nj-classes")
        known = functools.reduce(lambda have, new: have.unionByName(new.join(have.select("id"), "id", "left_anti")), held)
        degree = materialize(class_links(members, known, percent), "nj-degrees")
        discard(members, *held)
        found = of_set.join(degree, "id", "left").withColumn("links", F.coalesce("deg", F.lit(0)) + F.col("copies") - 1)
    else:
        discard(*held)
        found = of_set.withColumn("links", F.lit(None).cast("long"))
    found = found.join(whole.select("label", "least"), "label", "left")
    classes = found.select("f1", "f2", F.col("n_shingles").alias("size"), F.coalesce("least", "rep").alias("component"), "links")
    on = (prints["f1"] == classes["f1"]) & (prints["f2"] == classes["f2"]) & (prints["n_shingles"] == classes["size"])
    out = prints.join(classes, on, "left")
    out = out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id"), F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), "print")
    return out if links else out.drop("n_links")


def query(docs: DataFrame) -> DataFrame:
    return near_duplicates(docs).drop("print")
