"""Benchmark decontamination: windows of test words, hashed, broadcast and looked up at every training position.

Each window of ``n`` consecutive words of a benchmark item (an item with fewer words, but not none, is one window)
becomes one 64-bit hash. A scan maps the words of whole documents to the benchmark's vocabulary, rolls the same hash
over them, and verifies every hash hit word by word. The benchmark is sent in blocks of a bounded size; each block is
one pass over the documents, whose hits add to those of the passes before, so a larger benchmark costs more passes
and never a larger broadcast.

Defined cases: null, empty and word-less texts have no words and no hits; an empty or null benchmark text has no
window; repeated items count each by its own id, repeated documents are each scanned; empty tables give empty results
or no hits; null item ids are written as an empty string; columns that clash with new ones are replaced.
"""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import aside, computed, free_names, release, sent, shared_table, utf8

#: Bytes to words: A-Z lowered, every other byte below 0x80 that is no digit or letter made a space.
FOLD = bytes(b + 32 if 65 <= b <= 90 else b if b >= 128 or 97 <= b <= 122 or 48 <= b <= 57 else 32 for b in range(256))
PIECE = 1 << 20


def words_of(data: bytes):
    """Lists of words of the whole text, a bounded piece at a time."""
    at, end = 0, len(data)
    folded = data.translate(FOLD)
    while at < end:
        stop = min(end, at + PIECE)
        if stop < end:
            stop = folded.find(b" ", stop)
            stop = end if stop < 0 else stop
        yield folded[at:stop].split()
        at = stop


class WindowIndex:
    """The windows of one block of benchmark items, as arrays: vocabulary, sorted hashes, their words and items."""

    def __init__(self, items: list[tuple[str, bytes]], n: int):
        self.vocabulary: dict[bytes, int] = {}
        number = self.vocabulary
        self.item_ids = sorted({i for i, _ in items})
        at = {i: k for k, i in enumerate(self.item_ids)}
        runs = [(at[i], np.array([number.setdefault(w, len(number) + 1) for words in words_of(data) for w in words], np.int32)) for i, data in items]
        parts: dict[int, list] = {}
        for k, ids in runs:
            if size := min(n, len(ids)):
                windows = np.lib.stride_tricks.sliding_window_view(ids, size)
                parts.setdefault(size, []).append((windows, np.full(len(windows), k, np.int32)))
        for seed in range(1, 100):  # until no two windows share a hash
            self.values = np.random.default_rng(seed).integers(1, 1 << 63, len(number) + 1, dtype=np.uint64)
            self.values[0] = 0
            self.by_size = {}
            if all(self._add(size, np.concatenate([w for w, _ in own]), np.concatenate([k for _, k in own])) for size, own in sorted(parts.items())):
                return
        raise ValueError("windows share hashes under every seed")

    def _add(self, size: int, windows: np.ndarray, items: np.ndarray) -> bool:
        """Adds the windows (rows of word numbers) and the items that hold them; False if two different ones share a hash."""
        hashes = rolled(self.values[windows.ravel()], size)[::size]
        order = np.lexsort((items, hashes))
        hashes, windows, items = hashes[order], windows[order], items[order]
        again = np.concatenate([[False], hashes[1:] == hashes[:-1]])
        if (windows[1:][again[1:]] != windows[:-1][again[1:]]).any():
            return False
        fresh = ~again | np.concatenate([[True], items[1:] != items[:-1]])  # an item may hold a window twice
        firsts, owned = np.flatnonzero(~again), items[fresh]
        maybe = np.zeros(1 << 20, bool)
        maybe[hashes >> np.uint64(44)] = True
        offsets = np.concatenate([np.searchsorted(np.flatnonzero(fresh), firsts), [len(owned)]])
        self.by_size[size] = (hashes[firsts], windows[firsts], offsets, owned, maybe)
        return True

    def hits(self, ids: np.ndarray):
        """Positions, sizes and rows of ``by_size`` of all windows that occur; id 0 is no word of the benchmark."""
        values = self.values[ids]
        unknown = np.concatenate([[0], np.cumsum(ids == 0)])
        for size, (hashes, windows, *_, maybe) in self.by_size.items():
            if len(ids) < size:
                continue
            h = rolled(values, size)
            at = np.flatnonzero(maybe[h >> np.uint64(44)] & (unknown[size:] == unknown[: len(unknown) - size]))
            row = np.minimum(np.searchsorted(hashes, h[at]), len(hashes) - 1)
            same = hashes[row] == h[at]
            at, row = at[same], row[same]
            if len(at):
                same = (ids[at[:, None] + np.arange(size)] == windows[row]).all(axis=1)  # the words themselves
                yield at[same], size, row[same]


def rolled(values: np.ndarray, size: int) -> np.ndarray:
    """A polynomial hash modulo 2^64 of each run of ``size`` values, joined from runs of powers of two."""
    base = 0x9E3779B97F4A7C15
    out, done, run, length = None, 0, values, 1
    with np.errstate(over="ignore"):
        while True:
            if size & length:
                if out is None:
                    out, done = run, length
                else:
                    m = min(len(out), len(run) - done)
                    out, done = out[:m] * np.uint64(pow(base, length, 1 << 64)) + run[done : done + m], done + length
            if length * 2 > size:
                return out[: max(0, len(values) - size + 1)]
            run = run[: max(0, len(run) - length)] * np.uint64(pow(base, length, 1 << 64)) + run[length:]
            length *= 2


FOUND = "struct<n_words: bigint, hit_runs: array<bigint>, hit_items: array<string>>"


def _scan(index):
    """Column function of texts and what passes before have found: n_words, hit runs (word positions, end exclusive), item ids."""
    piece = PIECE

    def run(columns: Iterator[tuple[pa.Array, ...]]) -> Iterator[pa.Array]:
        found = pickle.loads(index.value)
        get = found.vocabulary.get

        def group(texts, before):
            """Words, runs and items of each of a group of texts."""
            parts, counts = [], []
            for data in texts:
                n = 0
                for words in words_of(data):
                    parts.append(np.fromiter((get(w, 0) for w in words), np.int32, len(words)))
                    n += len(words)
                parts.append(np.zeros(1, np.int32))
                counts.append(n)
            ids = np.concatenate(parts) if parts else np.zeros(0, np.int32)
            starts = np.cumsum([0, *[c + 1 for c in counts]])
            spans, owned = {}, {}
            for at, size, row in found.hits(ids):
                _, _, offsets, items, _ = found.by_size[size]
                for d, a, r in zip((np.searchsorted(starts, at, "right") - 1).tolist(), at.tolist(), row.tolist()):
                    spans.setdefault(d, []).append((a - int(starts[d]), a - int(starts[d]) + size))
                    owned.setdefault(d, set()).update(items[offsets[r] : offsets[r + 1]].tolist())
            for d, (n, (runs, items)) in enumerate(zip(counts, before)):
                if d in spans:
                    runs = merged([*zip(runs[::2], runs[1::2]), *spans[d]])
                    items = sorted({*items, *(found.item_ids[i] for i in owned[d])})
                yield n, runs, items

        for texts, runs, items in columns:
            rows, some, before, held = [], [], [], 0
            for i, x in enumerate(utf8(texts)):
                some.append(x.as_py() or b"")
                before.append((runs[i].as_py(), items[i].as_py()))
                held += len(some[-1])
                if held >= piece or i + 1 == len(texts):
                    rows += group(some, before)
                    some, before, held = [], [], 0
            yield pa.StructArray.from_arrays([pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.list_(pa.int64())), pa.array([r[2] for r in rows], pa.list_(pa.string()))], names=["n_words", "hit_runs", "hit_items"])
            release()

    return computed(run, FOUND)


def merged(spans: list[tuple[int, int]]) -> list[int]:
    """Flat list of the starts and ends of the union of the spans."""
    out: list[int] = []
    for a, b in sorted(spans):
        if out and a <= out[-1]:
            out[-1] = max(out[-1], b)
        else:
            out += [a, b]
    return out


def pieces(benchmark: DataFrame, n: int, item_id: str, item_text: str, block_bytes: int) -> DataFrame:
    """(i, t, b): item ids as strings, pieces of their texts that together hold all their windows, and the block each is dealt to.

    Pieces of a long text share n - 1 words. Each piece is dealt by its own draw, so repeats of an item spread, too.
    """
    limit = max(1, block_bytes // 8)

    def cut(batches):
        for batch in batches:
            ids, texts = [], []
            for i, x in zip(batch.column(0).to_pylist(), batch.column(1)):
                data = x.as_py()
                if len(data) <= limit:
                    ids.append(i)
                    texts.append(data)
                    continue
                held, size, cuts = [], 0, 0
                for words in words_of(data):
                    for w in words:
                        held.append(w)
                        size += len(w) + 1
                        if size >= limit and len(held) > n:
                            ids.append(i)
                            texts.append(b" ".join(held))
                            cuts += 1
                            held = held[len(held) - n + 1 :] if n > 1 else []
                            size = sum(map(len, held))
                if not cuts or len(held) >= n:
                    ids.append(i)
                    texts.append(b" ".join(held))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.string()), pa.array(texts, pa.binary())], names=["i", "t"])

    items = benchmark.select(F.coalesce(F.col(item_id).cast("string"), F.lit("")).alias("i"), F.coalesce(F.col(item_text), F.lit("")).cast("binary").alias("t"))
    return shared_table(items.mapInArrow(cut, "i string, t binary").withColumn("b", F.rand(7)), "benchmark")


def scan_contamination(docs: DataFrame, benchmark: DataFrame, n: int = 10, text: str = "text", item_id: str = "item_id", item_text: str = "text", block_bytes: int = 8 << 20) -> DataFrame:
    """docs with ``n_words``, ``hit_runs`` (start, end, start, end, ... in words), ``hit_items`` (ids as strings, sorted), ``n_hit`` and ``contaminated``.

    About block_bytes of benchmark text, in pieces of an eighth of that at most, are collected and broadcast for one pass.
    """
    spark = docs.sparkSession
    items = pieces(benchmark, n, item_id, item_text, block_bytes)
    total = items.agg(F.sum(F.length("t"))).first()[0] or 0
    blocks = -(-total // block_bytes) or 1
    out = free_names(docs, "n_words", "hit_runs", "hit_items", "n_hit", "contaminated", "__found")
    runs, ids = F.array().cast("array<bigint>"), F.array().cast("array<string>")
    for b in range(blocks):
        mine = items.where(F.floor(F.col("b") * blocks) == b)
        index = sent(spark, WindowIndex([(r.i, bytes(r.t)) for r in mine.toLocalIterator()], n))
        out = out.withColumn("__found", _scan(index)(F.col(text), runs, ids))
        runs, ids = F.col("__found.hit_runs"), F.col("__found.hit_items")
        if b % 4 == 3 and b + 1 < blocks:  # so many Python workers in a row at most
            out = shared_table(out, "decontaminate")
    out = out.withColumns({c: F.col(f"__found.{c}") for c in ("n_words", "hit_runs", "hit_items")}).drop("__found")
    hit = F.aggregate(F.sequence(F.lit(0), F.size("hit_runs") - 2, F.lit(2)), F.lit(0).cast("long"), lambda s, i: s + F.get("hit_runs", i + 1) - F.get("hit_runs", i))
    return out.withColumn("n_hit", F.when(F.size("hit_runs") > 0, hit).otherwise(F.lit(0).cast("long"))).withColumn("contaminated", F.col("n_hit") > 0)


def cut_runs(data: bytes, runs: list[int]) -> bytes:
    """data without the words of the runs; what stands between two cut words goes with them."""
    folded = np.frombuffer(data.translate(FOLD), np.uint8) != 32
    edge = np.diff(np.concatenate([[0], folded.astype(np.int8), [0]]))
    starts, ends = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    out, at = [], 0
    for a, b in zip(runs[::2], runs[1::2]):
        out.append(data[at : starts[a]])
        at = int(ends[b - 1])
    return b"".join([*out, data[at:]])


def decontaminate(docs: DataFrame, benchmark: DataFrame, mode: str = "documents", n: int = 10, text: str = "text", **kw) -> DataFrame:
    """docs without contamination, in the columns of docs. mode ``documents``: contaminated rows go; ``spans``: the hit words go, the row stays."""
    rows, restore = aside(docs, "n_words", "hit_runs", "hit_items", "n_hit", "contaminated")
    found = scan_contamination(rows, benchmark, n, text, **kw)
    if mode == "documents":
        return restore(found.where(~F.col("contaminated")))
    if mode != "spans":
        raise ValueError(f"mode: documents or spans, not {mode}")

    def cut(columns: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for texts, spans in columns:
            yield pa.array([cut_runs(x.as_py(), r.as_py()).decode() if len(r) else None for x, r in zip(utf8(texts), spans)], pa.string())

    found = found.withColumn("__cut", computed(cut, "string")(F.col(text), F.col("hit_runs")))
    return restore(found.withColumn(text, F.coalesce("__cut", text)))
