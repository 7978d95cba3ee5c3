"""Secret scanning: fixed kinds by pattern, further spans by sliding-window entropy.

Candidates are maximal runs of token characters.  A run is classed by its alphabet (hex, base64,
alphanumeric); a window of fixed length slides over it while counts per character, and with them
the Shannon entropy, are updated by the one character that enters and the one that leaves.  Spans of
a fixed kind are cut out of a run first.  A stretch whose best window reaches its class's bound is a span
of kind ``entropy``, unless it or its run is on the allow list.

Cases: null text is empty; a text without spans has empty ``spans`` and the digest of the empty
string; texts are scanned whole; repeated rows give equal results; extra columns are ignored.
"""
from __future__ import annotations

import hashlib
import math
import re
from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import DataFrame

from runwise.llm.common import arrow_map, text_chunks

ASSIGN = re.compile(r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
_ASSIGN_WORDS = ("passw", "secret", "token", "apikey", "api_key")
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{16,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{20,}")
_LOWER = {c: c + 32 for c in range(65, 91)}
KINDS = ("assign", "access", "hex", "entropy")
WINDOW = 20
CHUNK = 1 << 20
#: Bits per character that a window must reach, by class of the run.  Of 20,000 simulated uniformly random tokens of 20 characters
#: 0.5 % of base64, 0.7 % of alnum and 3.0 % of hex ones stay below; of 24 characters 0.1 %, 0.1 % and 0.7 %.
BOUNDS = {"hex": 3.0, "base64": 3.6, "alnum": 3.6}
#: Never reported: placeholders, ids and long words of one kind of letter.
ALLOW = [re.compile(p) for p in (
    r"[0-9]+", r"[A-Z]?[a-z]+", r"[A-Z]+", r"(?i:example|sample|dummy|placeholder|changeme|xxxx).*", r".*(?i:EXAMPLE|EXAMPLEKEY)",
    r"(.)\1*", r"[=_/+-]+", r"[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}",
    r"(?:[A-Za-z]+[-_/])+[A-Za-z]+")]
_HEX_RUN, _ALNUM = re.compile(r"[0-9a-fA-F]+"), re.compile(r"[A-Za-z0-9]+")


def max_entropy(run: str, window: int = WINDOW) -> float:
    """Largest Shannon entropy (bits per character) of a window, by incremental counts."""
    w = min(window, len(run))
    if not w:
        return 0.0
    term = [0.0] + [c * math.log2(c) for c in range(1, w + 1)]
    count: dict[str, int] = {}
    total = best = 0.0
    for i, c in enumerate(run):
        k = count.get(c, 0)
        total += term[k + 1] - term[k] if k < w else 0.0
        count[c] = k + 1
        if i >= w:
            out = run[i - w]
            k = count[out]
            total += term[k - 1] - (term[k] if k <= w else 0.0)
            count[out] = k - 1
        if i >= w - 1:
            best = max(best, math.log2(w) - total / w)
    return best


def run_class(run: str) -> str:
    return "hex" if _HEX_RUN.fullmatch(run) else "alnum" if _ALNUM.fullmatch(run) else "base64"


def allowed(run: str, extra: tuple[re.Pattern, ...] = ()) -> bool:
    return any(p.fullmatch(run) for p in (*ALLOW, *extra))


def uncovered(text: str, start: int, end: int, base: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Stretches of a run, WINDOW characters or more, outside the base spans that meet it (in order); one separator beside a span is dropped."""
    out, at, cut = [], start, False
    for a, b in [*base, (end, end)]:
        lo, hi = at, min(a, end)
        lo += cut and lo < hi and text[lo] in "/_=-"
        hi -= a < end and lo < hi and text[hi - 1] in "/_=-"
        if hi - lo >= WINDOW:
            out.append((lo, hi))
        at, cut = max(at, b), True
    return out


def joined(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans in order, overlapping ones as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a < out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def find_spans(text: str, allow: tuple[re.Pattern, ...] = ()) -> list[tuple[int, int, str]]:
    """All spans of the text as (start, end, kind), by start, then kind."""
    out: list[tuple[int, int, int]] = []
    low = text.translate(_LOWER) if text.isascii() else text.lower()
    if any(w in low for w in _ASSIGN_WORDS):
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if len(m[1]) >= 12]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    out += [(m.start(), 2, m.end()) for m in HEX.finditer(text)]
    base, k = joined([(a, b) for a, _, b in out]), 0  # runs and spans are swept together, each once
    for m in CANDIDATE.finditer(text):
        while k < len(base) and base[k][1] <= m.start():
            k += 1
        if allowed(m[0], allow):
            continue
        last = k
        while last < len(base) and base[last][0] < m.end():
            last += 1
        for a, b in uncovered(text, m.start(), m.end(), base[k:last]):
            run = text[a:b]
            if (run == m[0] or not allowed(run, allow)) and max_entropy(run) >= BOUNDS[run_class(run)]:
                out.append((a, 3, b))
    out.sort()
    return [(a, b, KINDS[k]) for a, k, b in out]


def join_spans(spans: list[tuple[int, int, str]]) -> str:
    return ",".join(f"{kind}:{a}:{b}" for a, b, kind in spans)


def scan_secrets(docs: DataFrame, allow: tuple[str, ...] = (), finder: Callable = find_spans) -> DataFrame:
    """(doc_id, n_assign, n_access, n_hex, n_entropy, base, spans) of each document; base and spans as text."""
    extra = tuple(re.compile(p) for p in allow)

    def work(batch):
        for lo, hi in text_chunks(batch, "text", CHUNK):
            rows = [finder(t or "", extra) for t in batch.column("text").slice(lo, hi - lo).to_pylist()]
            counts = [pa.array([sum(k == kind for _, _, k in r) for r in rows], pa.int64()) for kind in KINDS]
            base = [join_spans([s for s in r if s[2] != "entropy"]) for r in rows]
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").slice(lo, hi - lo), *counts, pa.array(base, pa.string()), pa.array([join_spans(r) for r in rows], pa.string()),
                 pa.array([hashlib.sha256(b.encode()).hexdigest() for b in base], pa.string())],
                ["doc_id", "n_assign", "n_access", "n_hex", "n_entropy", "base", "spans", "base_sha256"])

    return arrow_map(docs.select("doc_id", "text"), work, "doc_id long, n_assign long, n_access long, n_hex long, n_entropy long, base string, spans string, base_sha256 string")


def redact(text: str, mark: str = "[secret]") -> str:
    """The text with every span replaced; overlapping spans become one mark."""
    out, at = [], 0
    for a, b, _ in find_spans(text):
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def query(docs: DataFrame) -> DataFrame:
    return scan_secrets(docs).select("doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans", "n_entropy")
