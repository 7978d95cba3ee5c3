"""SentencePiece encoding and decoding over a lattice of pieces.

Text is normalised as the model says (a leading blank, blanks as U+2581) and cut into *words*: a cut
falls between two characters that no piece holds side by side, so that words can be encoded alone.
The distinct words of a chunk form a relation; its substrings of bounded length are equi-joined
to the piece table by 64-bit hash, which gives the lattice's edges, grouped by word.  The fold over a
word's lattice depends on the model: for unigram models the Viterbi recursion over positions (best
score; on ties the longer last piece), for BPE models the best-scored (then leftmost) mergeable
neighbours are merged until no edge covers two neighbours.  All words of a chunk are folded together
in numpy.  Characters that no piece holds become byte pieces, or the unknown piece.

``viterbi_words`` is the same lattice for a table of words, as Spark joins and a higher-order
aggregate.  It is not the main path for documents: sending every word occurrence to its word's
encoding needs more disk than the budget (README).

Cases: null text has no tokens and decodes to null; empty text has no tokens; white space is kept as
it is; texts are never cut short; repeated rows give equal results; extra columns are ignored.
"""
from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from runwise.llm.common import arrow_map

BLANK = "\u2581"
CHUNK_CHARS = 1 << 21
_MUL = np.uint64(0x9E3779B97F4A7C15)


def _step(h: np.ndarray, c: np.ndarray) -> np.ndarray:
    """Hash of a substring extended by one character."""
    h = (h ^ (c.astype(np.uint64) + np.uint64(0x51ED27))) * _MUL
    return h ^ (h >> np.uint64(29))


@dataclass
class Pieces:
    """A piece table: what a model file holds, as arrays; small and of fixed size."""

    texts: list[str]
    scores: np.ndarray
    kind: str  # bpe or unigram
    unknown: int
    byte_ids: np.ndarray  # id of each byte's piece, -1 where there is none
    special: frozenset[int] = frozenset()
    prefix_blank: bool = True
    keys: np.ndarray = field(init=False)
    ids: np.ndarray = field(init=False)

    def __post_init__(self):
        normal = [(i, t) for i, t in enumerate(self.texts) if i not in self.special and t]
        self.longest = max((len(t) for _, t in normal), default=1)
        h = np.zeros(len(normal), np.uint64)
        for k, (_, t) in enumerate(normal):
            v = np.zeros(1, np.uint64)
            for c in t:
                v = _step(v, np.array([ord(c)]))
            h[k] = v[0]
        order = np.argsort(h)
        self.keys, self.ids = h[order], np.array([i for i, _ in normal], np.int32)[order]
        if (self.keys[1:] == self.keys[:-1]).any():
            raise ValueError("piece table holds a piece twice")
        self.seen = np.zeros(1 << 20, bool)
        self.seen[(self.keys >> np.uint64(44)).astype(np.int64)] = True
        inner = sorted({c for _, t in normal if len(t) > 1 for c in t})
        self.alphabet = np.array([ord(c) for c in inner], np.uint32)
        at = {c: k + 1 for k, c in enumerate(inner)}
        self.joins = np.zeros((len(inner) + 1, len(inner) + 1), bool)
        for _, t in normal:
            for a, b in zip(t, t[1:], strict=False):
                self.joins[at[a], at[b]] = True
        self.classes = np.zeros(0x110000, np.uint16)
        self.classes[self.alphabet] = np.arange(1, len(inner) + 1)
        out = [bytes([int(self.texts[i][3:5], 16)]) if i in set(self.byte_ids.tolist()) else b"" if i in self.special and i != self.unknown
               else t.replace(BLANK, " ").encode() for i, t in enumerate(self.texts)]
        out[self.unknown] = " \u2047 ".encode()
        self.out_bytes = np.frombuffer(b"".join(out), np.uint8)
        self.out_len = np.array([len(b) for b in out], np.int64)
        self.out_at = np.concatenate([[0], np.cumsum(self.out_len)[:-1]])

    def find(self, h: np.ndarray) -> np.ndarray:
        """Ids of hashed substrings, -1 where no piece has that hash."""
        flat = h.ravel()
        out = np.full(flat.shape, -1, np.int32)
        maybe = np.flatnonzero(self.seen[(flat >> np.uint64(44)).astype(np.int64)])
        k = np.minimum(np.searchsorted(self.keys, flat[maybe]), len(self.keys) - 1)
        hit = self.keys[k] == flat[maybe]
        out[maybe[hit]] = self.ids[k[hit]]
        return out.reshape(h.shape)


def load_pieces(model_file: str, kind: str = "auto") -> Pieces:
    """Read a model file with the public library; ``kind`` auto: BPE where scores are minus whole ranks."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=model_file)
    n = len(sp)
    texts, scores = [sp.id_to_piece(i) for i in range(n)], np.array([sp.get_score(i) for i in range(n)])
    bytes_of = np.full(256, -1, np.int64)
    special = set()
    for i in range(n):
        if sp.is_byte(i):
            bytes_of[int(texts[i][3:5], 16)] = i
            special.add(i)
        elif sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i):
            special.add(i)
    if kind == "auto":
        usual = scores[[i for i in range(n) if i not in special]]
        kind = "bpe" if (usual == np.round(usual)).all() else "unigram"
    return Pieces(texts, scores, kind, sp.unk_id(), bytes_of, frozenset(special))


def _fold_bpe(edge: np.ndarray, length: np.ndarray, scores: np.ndarray) -> np.ndarray:
    """Piece length at each position where a piece starts, 0 elsewhere.  ``edge[w, i, l]``: id of the l+1 characters at i."""
    n, width, longest = edge.shape
    seg = (np.arange(width) < length[:, None]).astype(np.int64)
    gain = np.where(edge >= 0, scores[edge], -np.inf)
    todo = np.arange(n)
    cols = np.arange(width)
    while len(todo):
        s = seg[todo]
        nxt = cols + s
        other = np.take_along_axis(np.pad(s, ((0, 0), (0, width + 1)))[:, :2 * width + 1], np.minimum(nxt, 2 * width), axis=1)
        both = s + other
        ok = (s > 0) & (other > 0) & (both <= longest)
        g = np.where(ok, gain[todo[:, None], cols, np.where(ok, both - 1, 0)], -np.inf)
        best = g.argmax(axis=1)
        live = g[np.arange(len(todo)), best] > -np.inf
        rows, at = np.flatnonzero(live), best[live]
        w = todo[rows]
        step = s[rows, at]
        seg[w, at] = both[rows, at]
        seg[w, at + step] = 0
        todo = w
    return seg


#: Longer words are merged one by one over a heap.
LONG_WORD = 64


def _merge_long(chars: np.ndarray, p: Pieces) -> tuple[np.ndarray, np.ndarray]:
    """Ids and first characters of one word's pieces, as _fold_bpe finds them, in n log n steps: best-scored, then leftmost mergeable neighbours come off a heap."""
    n = len(chars)
    seg, after, before = np.ones(n, np.int64), np.arange(1, n + 1), np.arange(-1, n - 1)
    h = np.zeros((n, p.longest), np.uint64)  # hashes of the substrings at each position, by length
    for size in range(1, min(p.longest, n) + 1):
        last = h[:n - size + 1, size - 2] if size > 1 else np.zeros(n, np.uint64)
        h[:n - size + 1, size - 1] = _step(last, chars[size - 1:])
    edge = np.where(np.arange(1, p.longest + 1) <= n - np.arange(n)[:, None], p.find(h), -1)
    heap: list[tuple[float, int, int, int]] = []

    def offer(i: int) -> None:
        j = int(after[i])
        if i >= 0 and j < n and seg[i] + seg[j] <= p.longest and (e := edge[i, seg[i] + seg[j] - 1]) >= 0:
            heapq.heappush(heap, (-p.scores[e], i, int(seg[i]), int(seg[j])))

    for i in range(n - 1):
        offer(i)
    while heap:
        _, i, a, b = heapq.heappop(heap)
        j = i + a
        if seg[i] != a or j >= n or seg[j] != b:
            continue  # one of the two was merged since
        seg[i], seg[j], after[i] = a + b, 0, after[j]
        if after[i] < n:
            before[after[i]] = i
        offer(i)
        if before[i] >= 0:
            offer(int(before[i]))
    at = np.flatnonzero(seg)
    return edge[at, seg[at] - 1], chars[at]


def _fold_viterbi(edge: np.ndarray, length: np.ndarray, scores: np.ndarray, unknown_score: float) -> np.ndarray:
    """As _fold_bpe, for the best sum of scores; on ties the longer last piece."""
    n, width, longest = edge.shape
    best = np.full((n, width + 1), -np.inf)
    back = np.ones((n, width + 1), np.int64)
    best[:, 0] = 0
    for end in range(1, width + 1):
        for size in range(1, min(longest, end) + 1):
            e = edge[:, end - size, size - 1]
            gain = np.where(e >= 0, scores[e], unknown_score if size == 1 else -np.inf)
            total = best[:, end - size] + gain
            better = total >= best[:, end]
            best[:, end] = np.where(better, total, best[:, end])
            back[:, end] = np.where(better, size, back[:, end])
    seg = np.zeros((n, width), np.int64)
    at = length.copy()
    while (at > 0).any():
        rows = np.flatnonzero(at > 0)
        size = back[rows, at[rows]]
        at[rows] -= size
        seg[rows, at[rows]] = size
    return seg


def _spelled(rows: np.ndarray, k: int, w: np.ndarray, ids: np.ndarray, first: np.ndarray, p: Pieces) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(words, numbers of ids, ids) of k words: pieces with their words and first characters; ids of -1 become bytes or the unknown piece."""
    w = w if len(w) == len(ids) else np.zeros(len(ids), np.int64)
    bad = np.flatnonzero(ids < 0)
    if len(bad):
        whole = [p.byte_ids[np.frombuffer(chr(x).encode("utf-8", "surrogatepass"), np.uint8)] for x in first[bad]]
        whole = [b if (b >= 0).all() else np.array([p.unknown]) for b in whole]
        reps = np.ones(len(ids), np.int64)
        reps[bad] = [len(b) for b in whole]
        at = np.cumsum(reps) - reps
        w, out = np.repeat(w, reps), np.repeat(ids, reps)
        for j, b in zip(bad, whole, strict=True):
            out[at[j]:at[j] + len(b)] = b
        ids = out
    return rows, np.bincount(w, minlength=k), ids


def encode_words(chars: np.ndarray, start: np.ndarray, length: np.ndarray, p: Pieces) -> tuple[np.ndarray, np.ndarray]:
    """Ids of distinct words end to end, and their offsets; a word is ``chars[start:start + length]``."""
    parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    order = np.argsort(length, kind="stable")
    if p.kind == "bpe":  # long words one by one
        short = int(np.searchsorted(length[order], LONG_WORD, "right"))
        for k in order[short:]:
            c = chars[start[k]:start[k] + length[k]]
            parts.append(_spelled(np.array([k]), 1, np.zeros(0, np.int64), *_merge_long(c, p), p))
        order = order[:short]
    lo = 0
    while lo < len(order):
        width = int(length[order[lo]])
        width = width if width <= 12 else 1 << (width - 1).bit_length()
        hi = int(np.searchsorted(length[order], width, "right"))
        reach = min(p.longest, width)
        hi = min(hi, lo + max(1, (1 << 21) // (width * reach)))
        rows = order[lo:hi]
        cell = start[rows][:, None] + np.arange(width)
        inside = np.arange(width) < length[rows][:, None]
        c = np.where(inside, chars[np.minimum(cell, len(chars) - 1)], 0)
        edge = np.full((len(rows), width, reach), -1, np.int32)
        h = np.zeros((len(rows), width), np.uint64)
        for size in range(1, reach + 1):
            m = width - size + 1
            h = _step(h[:, :m], c[:, size - 1:])
            found = p.find(h)
            edge[:, :m, size - 1] = np.where(inside[:, size - 1:], found, -1)
        fold = _fold_bpe(edge, length[rows], p.scores) if p.kind == "bpe" else _fold_viterbi(edge, length[rows], p.scores, float(p.scores.min()) - 10)
        w, i = np.nonzero(fold)
        parts.append(_spelled(rows, len(rows), w, edge[w, i, fold[w, i] - 1], c[w, i], p))
        lo = hi
    count = np.zeros(len(length), np.int64)
    for rows, n, _ in parts:
        count[rows] = n
    off = np.concatenate([[0], np.cumsum(count)])
    flat = np.zeros(off[-1], np.int32)
    for rows, n, ids in parts:
        flat[np.repeat(off[rows], n) + np.arange(len(ids)) - np.repeat(np.cumsum(n) - n, n)] = ids
    return flat, off


def encode_texts(texts: list[str], p: Pieces) -> tuple[np.ndarray, np.ndarray]:
    """Ids of all texts end to end, and their offsets."""
    lead = " " if p.prefix_blank else ""
    joined = "".join(lead + t if t else "" for t in texts)
    chars = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32).copy()
    sizes = np.array([len(t) + len(lead) if t else 0 for t in texts], np.int64)
    ends = np.cumsum(sizes)
    if not len(chars):
        return np.zeros(0, np.int32), np.zeros(len(texts) + 1, np.int64)
    chars[chars == 0x20] = ord(BLANK)
    cls = p.classes[np.minimum(chars, 0x10FFFF)]
    cut = np.ones(len(chars), bool)
    cut[1:] = ~p.joins[cls[:-1], cls[1:]]
    cut[(ends - sizes)[sizes > 0]] = True
    start = np.flatnonzero(cut)
    length = np.diff(np.append(start, len(chars)))
    inside = np.arange(len(chars)) - np.repeat(start, length)
    from runwise.llm.vec import mix64, powers

    key = mix64(np.add.reduceat(mix64(chars.astype(np.uint64) + np.uint64(77)) * powers(int(length.max()))[inside], start) + length.astype(np.uint64))
    _, first, word = np.unique(key, return_index=True, return_inverse=True)
    flat, off = encode_words(chars, start[first], length[first], p)
    n = np.diff(off)[word]
    total = int(n.sum())
    at = np.cumsum(n) - n
    ids = flat[np.repeat(off[:-1][word] - at, n) + np.arange(total)]
    doc_of_word = np.searchsorted(ends, start, "right")
    per_doc = np.bincount(doc_of_word, weights=n, minlength=len(texts)).astype(np.int64)
    return ids, np.concatenate([[0], np.cumsum(per_doc)])


def decode_ids(ids: np.ndarray, off: np.ndarray, p: Pieces) -> list[bytes]:
    """UTF-8 bytes of each text; the leading blank that encoding put there is dropped."""
    n = p.out_len[ids]
    total = int(n.sum())
    at = np.cumsum(n) - n
    raw = p.out_bytes[np.repeat(p.out_at[ids] - at, n) + np.arange(total)].tobytes() if total else b""
    edges = np.concatenate([at, [total]])[off] if len(ids) else np.zeros(len(off), np.int64)
    out = []
    for a, b in zip(edges, edges[1:], strict=False):
        piece = raw[a:b]
        out.append(piece[1:] if p.prefix_blank and piece[:1] == b" " else piece)
    return out


def _chunks(texts: list[str | None]) -> Iterator[tuple[int, int]]:
    lo = held = 0
    for i, t in enumerate(texts):
        n = len(t or "")
        if i > lo and held + n > CHUNK_CHARS:
            yield lo, i
            lo, held = i, 0
        held += n
    if lo < len(texts):
        yield lo, len(texts)


def encode(docs: DataFrame, pieces: Pieces) -> DataFrame:
    """(doc_id, tokens): the ids of each whole text; null for null text."""
    shared = docs.sparkSession.sparkContext.broadcast(pieces)

    def work(batch):
        texts = batch.column("text").to_pylist()
        for lo, hi in _chunks(texts):
            ids, off = encode_texts([t or "" for t in texts[lo:hi]], shared.value)
            arr = pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(ids))
            if any(t is None for t in texts[lo:hi]):
                arr = pa.array([None if t is None else v for t, v in zip(texts[lo:hi], arr.to_pylist(), strict=True)], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(lo, hi - lo), arr], ["doc_id", "tokens"])

    return arrow_map(docs.select("doc_id", "text"), work, "doc_id long, tokens array<int>")


def decode(tokens: DataFrame, pieces: Pieces) -> DataFrame:
    """(doc_id, text) of a table (doc_id, tokens); bytes that are no UTF-8 become U+FFFD."""
    shared = tokens.sparkSession.sparkContext.broadcast(pieces)

    def work(batch):
        col = batch.column("tokens")
        off = np.concatenate([[0], np.cumsum(np.asarray(pa.compute.fill_null(pa.compute.list_value_length(col), 0)))]).astype(np.int64)
        raw = decode_ids(np.asarray(col.flatten()), off, shared.value)
        null = np.asarray(col.is_null())
        yield pa.RecordBatch.from_arrays([
            batch.column("doc_id"), pa.array([None if n else b.decode("utf-8", "replace") for b, n in zip(raw, null, strict=True)], pa.string())], ["doc_id", "text"])

    return arrow_map(tokens.select("doc_id", "tokens"), work, "doc_id long, text string")


def token_counts(docs: DataFrame, pieces: Pieces) -> DataFrame:
    """(doc_id, n_tokens, n_byte_tokens, tokens_sha256, round_trip): encoded, hashed and decoded again.

    round_trip says that decoding gives the text itself; the digest is of the ids as little-endian 32-bit integers.
    """
    import hashlib

    shared = docs.sparkSession.sparkContext.broadcast(pieces)

    def work(batch):
        p = shared.value
        texts = batch.column("text").to_pylist()
        is_byte = np.zeros(len(p.texts), bool)
        is_byte[p.byte_ids[p.byte_ids >= 0]] = True
        for lo, hi in _chunks(texts):
            ids, off = encode_texts([t or "" for t in texts[lo:hi]], p)
            back = decode_ids(ids, off, p)
            nb = np.diff(np.concatenate([[0], np.cumsum(is_byte[ids])])[off])
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id").slice(lo, hi - lo), pa.array(np.diff(off)), pa.array(nb.astype(np.int64)),
                pa.array([hashlib.sha256(ids[a:b].tobytes()).hexdigest() for a, b in zip(off, off[1:], strict=False)]),
                pa.array([b == (t or "").encode() for b, t in zip(back, texts[lo:hi], strict=True)])],
                ["doc_id", "n_tokens", "n_byte_tokens", "tokens_sha256", "round_trip"])

    return arrow_map(docs.select("doc_id", "text"), work, "doc_id long, n_tokens long, n_byte_tokens long, tokens_sha256 string, round_trip boolean")


def viterbi_words(words: DataFrame, pieces: DataFrame, longest: int = 16, unknown_score: float = -1e6) -> DataFrame:
    """(word, ids, score) of a table of distinct words, by joins and a higher-order aggregate.

    ``pieces``: (piece, id, score).  Substrings of up to ``longest`` characters are exploded and
    equi-joined with the pieces; a word's edges are gathered and folded by end position.  Single
    characters that are no piece get id -1 and ``unknown_score``.
    """
    spans = words.select("word", F.explode(F.sequence(F.lit(1), F.length("word"))).alias("i")).select(
        "word", "i", F.explode(F.sequence(F.lit(1), F.least(F.lit(longest), F.length("word") - F.col("i") + 1))).alias("n"))
    spans = spans.select("word", "i", "n", F.substring("word", F.col("i"), F.col("n")).alias("piece"))
    edges = spans.join(F.broadcast(pieces), "piece", "left").where(F.col("id").isNotNull() | (F.col("n") == 1))
    edges = edges.select("word", F.struct((F.col("i") + F.col("n") - 1).alias("e"), "n", F.coalesce("id", F.lit(-1)).alias("id"), F.coalesce("score", F.lit(unknown_score)).alias("s")).alias("edge"))
    lattice = edges.groupBy("word").agg(F.sort_array(F.collect_list("edge")).alias("edges"))
    # best[k]: best score and ids of the first k characters; edges come by end, shorter ones first
    start = "array(named_struct('s', cast(0 as double), 'ids', cast(array() as array<int>)))"
    grow = "named_struct('s', best[x.e - x.n].s + x.s, 'ids', concat(best[x.e - x.n].ids, array(x.id)))"
    fold = f"""aggregate(edges, {start}, (best, x) -> CASE
        WHEN size(best) = x.e THEN concat(best, array({grow}))
        WHEN best[x.e - x.n].s + x.s >= best[x.e].s THEN concat(slice(best, 1, x.e), array({grow}))
        ELSE best END)"""
    best = lattice.select("word", F.element_at(F.expr(fold), -1).alias("b"))
    return best.select("word", F.col("b.ids").alias("ids"), F.col("b.s").alias("score"))


def query(docs: DataFrame, model_file: str) -> DataFrame:
    return token_counts(docs, load_pieces(model_file))
