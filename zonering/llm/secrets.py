"""Secret scans over a trigram inverted index.

From each rule's pattern comes a Boolean query on trigrams that any match must contain. A block of documents gets an
index of the trigrams the queries name: for each, the documents that hold it, found in one pass over the block's bytes.
Postings are intersected and united as the query says; the pattern runs on the candidates alone. Rules without a
mandatory trigram (such as runs of hexadecimal digits) are scanned in full. The index is of bytes with A-Z lowered, and
blocks are of a bounded size but for a single longer text, so memory does not grow with the table. Of a long text, only
its bytes and their lowered copy are whole; everything else is made a slice at a time.

Spans are in code points, end exclusive. Defined cases: null and empty texts have no spans; repeated rows are scanned
each; clashing columns are replaced; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from re import _constants as C
from re import _parser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import aside, computed, free_names, release, utf8

#: kind, pattern, group whose length counts, least length. Fixed values of the contract: the first three.
RULES = [
    ("assign", r"(?i)(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", 2, 12),
    ("access", r"AKIA[A-Z0-9]+", 0, 18),
    ("hex", r"[0-9a-f]+", 0, 16),
    ("keyblock", r"-----BEGIN [A-Z ]*PRIVATE KEY-----", 0, 1),
    ("hosttoken", r"gh[pousr]_[A-Za-z0-9]+", 0, 40),
    ("webtoken", r"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 40),
    ("bearer", r"(?i)bearer\x20+([A-Za-z0-9+/_.~=-]+)", 1, 20),
    ("urlpass", r"[a-z][a-z0-9+.-]*://[^\s:/@]+:([^\s/@]+)@", 1, 8),
]
BLOCK_BYTES, SLICE, MOST = 4 << 20, 1 << 20, 16
FOLD = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))


def trigram_query(pattern: str):
    """What a text that matches must contain: a trigram (bytes), ("and", ...), ("or", ...), or None if nothing is known."""

    def both(op, parts):
        parts = list(dict.fromkeys(parts))
        return None if not parts else parts[0] if len(parts) == 1 else (op, *parts)

    def of_string(s: bytes):
        return both("and", [s[i : i + 3] for i in range(len(s) - 2)])

    def of_set(strings):
        queries = [of_string(s) for s in strings]
        return None if None in queries else both("or", queries)

    def conj(*queries):
        return both("and", [q for q in queries if q is not None])

    def join(a, b):
        return {x + y for x in a for y in b}

    def walk(items):
        """(strings the items spell, or None if too many; query)."""
        spelt, query = {b""}, None
        for item in items:
            exact, needed = one(*item)
            query = conj(query, needed)
            if exact is not None and spelt is not None and len(spelt) * len(exact) <= MOST:
                spelt = join(spelt, exact)
            else:  # what was spelt so far stands in the text as it is
                query = conj(query, of_set(spelt)) if spelt is not None and spelt != {b""} else query
                broken.append(1)
                spelt = exact if exact is not None else {b""}
        return spelt, query

    broken: list[int] = []

    def part(items):
        mark = len(broken)
        spelt, query = walk(items)
        whole = len(broken) == mark
        return (spelt, query) if whole else (None, conj(query, of_set(spelt)))

    def one(op, value):
        if op is C.LITERAL:
            return {chr(value).encode().translate(FOLD)}, None
        if op is C.IN and all(k is C.LITERAL for k, _ in value) and len(value) <= MOST:
            return {chr(v).encode().translate(FOLD) for _, v in value}, None
        if op is C.SUBPATTERN:
            return part(value[-1])
        if op is C.BRANCH:
            arms = [part(x) for x in value[1]]
            spelt = set().union(*(a for a, _ in arms if a is not None))
            if all(a is not None for a, _ in arms) and len(spelt) <= MOST:
                return spelt, None
            queries = [q if a is None else conj(q, of_set(a)) for a, q in arms]
            return None, None if None in queries else both("or", queries)
        if op in (C.MAX_REPEAT, C.MIN_REPEAT, C.POSSESSIVE_REPEAT):
            least, most, inner = value
            if (least, most) == (0, 1):
                spelt, _ = part(inner)
                return (spelt | {b""}, None) if spelt is not None else (None, None)
            spelt, query = part(inner)
            return None, (conj(query, of_set(spelt) if spelt is not None else None) if least else None)
        return (({b""}, None) if op is C.AT else (None, None))

    spelt, query = part(_parser.parse(pattern))
    return conj(query, of_set(spelt)) if spelt is not None else query


def named(query) -> set[bytes]:
    return set() if query is None else {query} if isinstance(query, bytes) else set().union(*map(named, query[1:]))


def characters(text: bytes, a: int, b: int) -> int:
    """Code points that begin in text[a:b], a slice at a time."""
    return sum(int(np.count_nonzero((np.frombuffer(text, np.uint8, min(SLICE, b - at), at) & 0xC0) != 0x80)) for at in range(a, b, SLICE))


def hex_runs(raw: np.ndarray, least: int) -> Iterator[tuple[int, int]]:
    """Starts and ends of runs of at least ``least`` bytes of 0-9a-f, a slice at a time."""
    open_at = None
    for lo in range(0, len(raw), SLICE):
        part = raw[lo : lo + SLICE]
        inside = ((part >= 48) & (part <= 57)) | ((part >= 97) & (part <= 102))
        edges = np.flatnonzero(inside[1:] != inside[:-1]) + 1 + lo
        first = [] if open_at is None else [open_at]
        if bool(inside[0]) != (open_at is not None):  # the slice begins with an edge
            first.append(lo)
        edges = np.concatenate([np.array(first, np.int64), edges])
        open_at = int(edges[-1]) if len(edges) % 2 else None
        a, b = edges[: len(edges) // 2 * 2 : 2], edges[1::2]
        long = b - a >= least
        yield from zip(a[long].tolist(), b[long].tolist())
    if open_at is not None and len(raw) - open_at >= least:
        yield open_at, len(raw)


class Scanner:
    """Rules with their queries and compiled patterns, over blocks of texts."""

    def __init__(self, rules=RULES):
        self.rules = [(kind, re.compile(p, re.ASCII), group, least, trigram_query(p), p) for kind, p, group, least in rules]
        grams = sorted(set().union(*(named(q) for *_, q, _ in self.rules)))
        self.number = {g: i + 1 for i, g in enumerate(grams)}
        self.table = np.zeros(1 << 24, np.uint16)
        for g, i in self.number.items():
            self.table[int.from_bytes(g, "big")] = i

    def index(self, block: np.ndarray, starts: np.ndarray) -> dict[bytes, set[int]]:
        """Postings: for each trigram that the block holds, its documents. Trigrams that cross documents meet a zero byte and are none."""
        pairs = [np.zeros(0, np.int64)]
        for lo in range(0, len(block) - 2, SLICE):
            part = block[lo : lo + SLICE + 2]
            found = self.table[part[:-2].astype(np.uint32) << 16 | part[1:-1].astype(np.uint32) << 8 | part[2:]]
            at = np.flatnonzero(found)
            doc = np.searchsorted(starts, at + lo, "right") - 1
            pairs.append(np.unique(found[at].astype(np.int64) << 32 | doc))
        pairs = np.unique(np.concatenate(pairs))
        out: dict[bytes, set[int]] = {}
        by = {i: g for g, i in self.number.items()}
        for x in pairs.tolist():
            out.setdefault(by[x >> 32], set()).add(x & 0xFFFFFFFF)
        return out

    def candidates(self, query, postings: dict[bytes, set[int]]) -> set[int]:
        if isinstance(query, bytes):
            return postings.get(query, set())
        sets = [self.candidates(q, postings) for q in query[1:]]
        return set.intersection(*sets) if query[0] == "and" else set.union(*sets)

    def scan(self, texts: list[bytes]) -> list[list[tuple[int, int, int]]]:
        """For each text its spans (start, end, rule) in code points, by start, then rule."""
        spans: list[list[tuple[int, int, int]]] = [[] for _ in texts]
        decoded: dict[int, str] = {}
        joined = b"\0\0".join([*texts, b""]) + b"\0\0"
        starts = np.cumsum([0, *[len(t) + 2 for t in texts]])[: len(texts)]
        block = np.frombuffer(joined.translate(FOLD), np.uint8)
        postings = self.index(block, starts)
        for k, (kind, pattern, group, least, query, source) in enumerate(self.rules):
            if query is None and source == r"[0-9a-f]+":  # in full, by a table of bytes instead of the pattern
                last, before, upto = -1, 0, 0
                for x, y in hex_runs(np.frombuffer(joined, np.uint8), least):
                    d = int(np.searchsorted(starts, x, "right")) - 1
                    if d != last:
                        last, before, upto = d, 0, 0
                    x, y = x - int(starts[d]), y - int(starts[d])
                    before, upto = before + characters(texts[d], upto, x), x
                    spans[d].append((before, before + y - x, k))
                continue
            for d in range(len(texts)) if query is None else sorted(self.candidates(query, postings)):
                if d not in decoded:
                    decoded[d] = texts[d].decode()
                spans[d] += [(m.start(), m.end(), k) for m in pattern.finditer(decoded[d]) if m.end(group) - m.start(group) >= least]
        return [sorted(own, key=lambda s: (s[0], s[2])) for own in spans]


def find_secrets(docs: DataFrame, rules=RULES, text: str = "text", redact: str | None = None) -> DataFrame:
    """docs with ``secrets``: array of (kind, start, end). redact: what stands for each span in the text; overlapping spans become one."""
    kinds, limit = [r[0] for r in rules], BLOCK_BYTES
    spans_type = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int64()), ("end", pa.int64())]))

    def hide(x: str, spans):
        parts, upto = [], 0
        for a, b, _ in spans:
            if a >= upto:
                parts += [x[upto:a], redact]
            upto = max(upto, b)
        return "".join([*parts, x[upto:]])

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        scanner = Scanner(rules)
        for batch in texts:
            spans, group, held = [], [], 0
            for i, x in enumerate(utf8(batch)):
                group.append(x.as_py() or b"")
                held += len(group[-1])
                if held >= limit or i + 1 == len(batch):
                    spans += scanner.scan(group)
                    group, held = [], 0
            hidden = [hide(batch[i].as_py(), s) if s and redact is not None else None for i, s in enumerate(spans)]
            found = pa.array([[{"kind": kinds[k], "start": a, "end": b} for a, b, k in s] for s in spans], spans_type)
            yield pa.StructArray.from_arrays([found, pa.array(hidden, pa.string())], names=["spans", "hidden"])
            release()

    scan = computed(run, "struct<spans: array<struct<kind: string, start: bigint, end: bigint>>, hidden: string>")
    out = free_names(docs, "secrets", "__scan").withColumn("__scan", scan(text)).withColumn("secrets", F.col("__scan.spans"))
    return (out if redact is None else out.withColumn(text, F.coalesce("__scan.hidden", text))).drop("__scan")


def redact_secrets(docs: DataFrame, mark: str = "[SECRET]", rules=RULES, text: str = "text") -> DataFrame:
    """docs with each span of its text replaced by the mark, in the columns of docs."""
    rows, restore = aside(docs, "secrets")
    return restore(find_secrets(rows, rules, text, mark))
