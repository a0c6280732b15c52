"""Benchmark decontamination by an FM-index per training shard.

The benchmark is read in blocks of bounded size. For each shard of documents the
words that the block knows are numbered; runs of known words (others cannot lie in
an occurrence) form the indexed sequence. Its Burrows-Wheeler transform is kept as
a wavelet matrix; all distinct test windows are searched backward at once by rank
queries; occurrences are located from sampled suffix positions and merged into
removal spans.

Defined results: a null text has no words; benchmark rows whose id or text is null
are left out; equal item ids count once; a document without words or a benchmark
without rows gives no hits; every row of documents is judged alone, whatever its id;
an empty table gives no rows; other columns of either table are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, LongType, StringType, StructField, StructType

from .kernel import ALNUM_WORD, LOWER, text_slabs, unused, window_starts, windows, words

#: Words of a window.
WINDOW = 10
#: Bytes of benchmark text that one block (and so one broadcast) holds at most, unless one item is longer.
BLOCK_BYTES = 16 << 20
#: Every so many text positions keep their suffix-array entry.
SAMPLE = 8


class WaveletMatrix:
    """Rank of any symbol in a sequence, one bit plane a level."""

    def __init__(self, seq: np.ndarray, sigma: int):
        self.bits = max(1, int(sigma).bit_length())
        self.n = len(seq)
        self.ones: list[np.ndarray] = []
        self.zeros: list[int] = []
        for level in range(self.bits - 1, -1, -1):
            bit = ((seq >> level) & 1).astype(bool)
            self.ones.append(np.concatenate(([0], np.cumsum(bit, dtype=np.int64))))
            self.zeros.append(int(self.n - self.ones[-1][-1]))
            seq = np.concatenate((seq[~bit], seq[bit]))

    def rank(self, symbol: np.ndarray, at: np.ndarray) -> np.ndarray:
        """How often each symbol stands before its place."""
        lo = np.zeros_like(at)
        for ones, zeros, level in zip(self.ones, self.zeros, range(self.bits - 1, -1, -1)):
            bit = ((symbol >> level) & 1).astype(bool)
            lo = np.where(bit, zeros + ones[lo], lo - ones[lo])
            at = np.where(bit, zeros + ones[at], at - ones[at])
        return at - lo

    def access(self, at: np.ndarray) -> np.ndarray:
        out = np.zeros_like(at)
        for ones, zeros in zip(self.ones, self.zeros):
            bit = ones[at + 1] - ones[at]
            out = 2 * out + bit
            at = np.where(bit == 1, zeros + ones[at], at - ones[at])
        return out


def suffix_order(seq: np.ndarray) -> np.ndarray:
    """Suffix array by prefix doubling; a suffix that ends first stands first."""
    n = len(seq)
    _, rank = np.unique(seq, return_inverse=True)
    rank = rank.astype(np.int64) + 1
    h = 1
    while True:
        after = np.zeros(n, np.int64)
        after[: n - h] = rank[h:]
        distinct, rank = np.unique(rank * (n + 2) + after, return_inverse=True)
        rank = rank + 1
        h *= 2
        if len(distinct) == n or h >= n:
            break
    order = np.empty(n, np.int64)
    order[rank - 1] = np.arange(n)
    return order


class FMIndex:
    """Backward search and location in a sequence of symbols 1..sigma that ends with its only 0."""

    def __init__(self, seq: np.ndarray, sigma: int, sample: int = SAMPLE):
        self.n = len(seq)
        order = suffix_order(seq)
        bwt = seq[order - 1]
        self.before = np.concatenate(([0], np.cumsum(np.bincount(seq, minlength=sigma + 1))))
        self.tree = WaveletMatrix(bwt, sigma)
        kept = order % sample == 0
        self.is_sampled, self.sampled_before, self.samples = kept, np.concatenate(([0], np.cumsum(kept))), order[kept]

    def search(self, patterns: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of patterns, given as one right-aligned matrix."""
        lo, hi = np.zeros(len(sizes), np.int64), np.full(len(sizes), self.n, np.int64)
        for j in range(patterns.shape[1]):
            live = np.flatnonzero((sizes > j) & (lo < hi))
            if not len(live):
                break
            c = patterns[live, patterns.shape[1] - 1 - j]
            lo[live] = self.before[c] + self.tree.rank(c, lo[live])
            hi[live] = self.before[c] + self.tree.rank(c, hi[live])
        return lo, np.maximum(lo, hi)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Text positions of rows, walking back to a sampled one."""
        at, out, steps = rows.copy(), np.zeros_like(rows), np.zeros_like(rows)
        todo = np.arange(len(rows))
        while len(todo):
            done = self.is_sampled[at[todo]]
            hit = todo[done]
            out[hit] = self.samples[self.sampled_before[at[hit]]] + steps[hit]
            todo = todo[~done]
            c = self.tree.access(at[todo])
            at[todo] = self.before[c] + self.tree.rank(c, at[todo])
            steps[todo] += 1
        return out


def test_windows(items: list[tuple[str, str]], window: int = WINDOW) -> dict:
    """The distinct windows of items as symbols of their own vocabulary, and the items of each."""
    ids = [item for item, _ in items]
    raw = [text.encode() for _, text in items]
    data = LOWER[np.frombuffer(b"".join(raw), np.uint8)]
    _, _, names, of_item = words(data, np.concatenate(([0], np.cumsum([len(x) for x in raw], dtype=np.int64))), ALNUM_WORD)
    vocabulary = np.unique(names)
    symbol = np.searchsorted(vocabulary, names) + 1
    start = np.flatnonzero(window_starts(of_item, window)) if len(names) else np.zeros(0, np.int64)
    key, size = windows(names, window)[start], np.full(len(start), window)
    # an item of fewer words is one window
    short = [(a, b) for a, b in zip(of_item[:-1].tolist(), of_item[1:].tolist()) if 0 < b - a < window]
    start = np.concatenate((start, np.array([a for a, _ in short], np.int64)))
    size = np.concatenate((size, np.array([b - a for a, b in short], np.int64)))
    key = np.concatenate([key, *(windows(names[a:b], b - a) for a, b in short)])
    item = np.searchsorted(of_item, start, side="right") - 1
    order = np.lexsort((item, key))
    first = np.flatnonzero(np.concatenate(([True], key[order][1:] != key[order][:-1]))) if len(order) else np.zeros(0, np.int64)
    at, size = start[order[first]], size[order[first]]
    matrix = np.zeros((len(first), window), np.int64)
    for j in range(window):
        own = size > j
        matrix[own, window - 1 - j] = symbol[at[own] + size[own] - 1 - j]
    owners = [sorted(set(x.tolist())) for x in np.split(item[order], first[1:])] if len(first) else []
    return {"vocabulary": vocabulary, "ids": ids, "patterns": matrix, "sizes": size, "owners": owners}


def scan_slab(tests: dict, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, list[list[tuple[int, int]]], list[list[str]], tuple]:
    """Words, removal spans (in words) and items of each document of a slab."""
    starts, ends, names, of_doc = words(LOWER[data], offsets, ALNUM_WORD)
    docs = len(offsets) - 1
    spans: list[list[tuple[int, int]]] = [[] for _ in range(docs)]
    items: list[list[str]] = [[] for _ in range(docs)]
    vocabulary = tests["vocabulary"]
    found = (starts, ends, of_doc)
    if not len(names) or not len(vocabulary):
        return np.diff(of_doc), spans, items, found
    at = np.minimum(np.searchsorted(vocabulary, names), len(vocabulary) - 1)
    symbol = np.where(vocabulary[at] == names, at + 1, 0)
    doc = np.repeat(np.arange(docs), np.diff(of_doc))
    # runs of known words within a document, as long as the shortest window at least
    known = symbol > 0
    head = known.copy()
    head[1:] &= ~(known[:-1] & (doc[1:] == doc[:-1]))
    run = np.cumsum(head) - 1
    sizes = np.bincount(run[known], minlength=int(run[-1]) + 1) if known.any() else np.zeros(0, np.int64)
    keep = np.flatnonzero(known & (sizes[np.maximum(run, 0)] >= tests["sizes"].min())) if len(sizes) else np.zeros(0, np.int64)
    if not len(keep):
        return np.diff(of_doc), spans, items, found
    gap = np.concatenate(([False], run[keep][1:] != run[keep][:-1]))
    place = np.arange(len(keep)) + np.cumsum(gap)
    seq = np.ones(int(place[-1]) + 2, np.int64)  # 1 separates runs, 0 ends the sequence
    seq[place] = symbol[keep] + 1
    seq[-1] = 0
    word_at = np.zeros(len(seq), np.int64)
    word_at[place] = keep
    index = FMIndex(seq, len(vocabulary) + 1)
    lo, hi = index.search(tests["patterns"] + 1, tests["sizes"])
    hit = np.flatnonzero(hi > lo)
    if not len(hit):
        return np.diff(of_doc), spans, items, found
    count = hi[hit] - lo[hit]
    rows = np.repeat(lo[hit] - np.concatenate(([0], np.cumsum(count)[:-1])), count) + np.arange(int(count.sum()))
    pattern = np.repeat(hit, count)
    first = word_at[index.locate(rows)]
    edge = np.zeros(len(names) + 1, np.int64)
    np.add.at(edge, first, 1)
    np.add.at(edge, first + tests["sizes"][pattern], -1)
    covered = np.cumsum(edge)[:-1] > 0
    at = np.flatnonzero(covered)
    broken = np.concatenate(([True], (at[1:] != at[:-1] + 1) | (doc[at[1:]] != doc[at[:-1]])))
    begin = at[broken]
    stop = np.concatenate((at[np.flatnonzero(broken)[1:] - 1], at[-1:])) + 1
    for b, e in zip(begin.tolist(), stop.tolist()):
        d = int(doc[b])
        spans[d].append((b - int(of_doc[d]), e - int(of_doc[d])))
    got: dict[int, set[str]] = {}
    for d, p in np.unique(np.stack((doc[first], pattern)), axis=1).T.tolist():
        got.setdefault(d, set()).update(tests["ids"][i] for i in tests["owners"][p])
    for d, x in got.items():
        items[d] = sorted(x)
    return np.diff(of_doc), spans, items, found


def benchmark_blocks(benchmark: DataFrame, block_bytes: int = BLOCK_BYTES) -> Iterator[list[tuple[str, str]]]:
    """Items in blocks of bounded size, whatever the benchmark's size."""
    block: list[tuple[str, str]] = []
    held = 0
    rows = benchmark.select(F.col("item_id").cast("string").alias("i"), F.col("text").alias("t")).where("i is not null and t is not null")
    for r in rows.toLocalIterator():
        if block and held + len(r.t) * 4 > block_bytes:
            yield block
            block, held = [], 0
        block.append((r.i, r.t))
        held += len(r.t) * 4
    if block:
        yield block


def _united(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans in order, those that overlap or touch as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


_SPAN = pa.struct([("start", pa.int64()), ("stop", pa.int64())])
_FOUND = StructType([StructField("spans", ArrayType(StructType([StructField("start", LongType()), StructField("stop", LongType())]))), StructField("items", ArrayType(StringType())), StructField("n_words", LongType())])


def found(docs: DataFrame, benchmark: DataFrame, window: int, block_bytes: int, name: str, cut: bool = False) -> DataFrame:
    """docs and a column of that name: spans, items and n_words. With cut, the words of spans are cut from the texts.

    A row goes through the blocks of the benchmark one after another and takes along what they
    find; every block is looked for in the text as it came, so results do not depend on blocks.
    """
    spark = docs.sparkSession
    columns, text_at = docs.columns, docs.columns.index("text")
    schema = StructType([*docs.schema.fields, StructField(name, _FOUND)])

    def scanner(tests, first, last):
        shared = spark.sparkContext.broadcast(tests)

        def scan(batches):
            for rows, data, offsets in text_slabs(batches):
                n, spans, items, (starts, ends, of_doc) = scan_slab(shared.value, data, offsets)
                if not first:  # what earlier blocks found
                    before = rows.column(len(columns)).to_pylist()
                    spans = [_united([*s, *((x["start"], x["stop"]) for x in e["spans"])]) for s, e in zip(spans, before)]
                    items = [sorted({*i, *e["items"]}) for i, e in zip(items, before)]
                own = list(rows.columns[: len(columns)])
                if cut and last and any(spans):
                    texts = own[text_at].to_pylist()
                    for d, s in enumerate(spans):
                        if s:
                            raw = data[offsets[d] : offsets[d + 1]].tobytes()
                            at, kept = 0, []
                            for a, b in s:
                                kept.append(raw[at : int(starts[of_doc[d] + a] - offsets[d])])
                                at = int(ends[of_doc[d] + b - 1] - offsets[d])
                            texts[d] = b"".join([*kept, raw[at:]]).decode()
                    own[text_at] = pa.array(texts, own[text_at].type)
                told = pa.StructArray.from_arrays([pa.array([[{"start": a, "stop": b} for a, b in s] for s in spans], pa.list_(_SPAN)), pa.array(items, pa.list_(pa.string())), pa.array(n, pa.int64())], names=["spans", "items", "n_words"])
                yield pa.record_batch([*own, told], names=[*columns, name])

        return scan

    waiting, first = None, True
    for block in benchmark_blocks(benchmark, block_bytes):
        if waiting is not None:
            docs, first = docs.mapInArrow(scanner(waiting, first, False), schema), False
        waiting = test_windows(block, window)
    return docs.mapInArrow(scanner(waiting or test_windows([], window), first, True), schema)


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Removal spans (in words, end exclusive) and items of each document; one row for each row of docs."""
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return found(plain, benchmark, window, block_bytes, "found").select("doc_id", "found.n_words", "found.spans", "found.items")


def decontaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """docs with the words of every removal span, and what stands between them, cut from the texts; all columns and rows stay.

    A text without hits is unchanged; n_chars follows where there is such a column.
    """
    name = unused(docs, "found")
    cut = found(docs, benchmark, window, block_bytes, name, cut=True)
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.when(F.size(f"{name}.spans") > 0, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return cut.select(*docs.columns)


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, tests = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "benchmark"))
    hits = F.expr("aggregate(spans, 0L, (n, s) -> n + s.stop - s.start)")
    return contamination(docs, tests).select(
        "doc_id", "n_words", hits.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(F.array_join(F.array_sort("items"), ","), 256).alias("items_sha256"), (F.size("spans") > 0).alias("contaminated")
    )
