"""Packing token sequences into training windows by best-fit decreasing.

Every document is tokenized whole; an overlong one is first cut into full windows,
which are sequences of their own. What remains of each document waits in a buffer of
bounded size. A full buffer is packed: pieces from the longest on go into the open
window with the least sufficient room, found in a segment tree over remaining
capacities. Gaps that are left are filled by cutting the emptiest windows, and what is
left of those is cut at powers of two, which need no padding.

The work is map-only: each input partition packs its own buffers, so no key can be hot.

Defined results: a null text is empty, and an empty text is the single end id; rows that
repeat an id are packed each; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

import json
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession

from .kernel import text_slabs

#: Ids of a window, and the id that ends each document.
WINDOW, END_ID = 2048, 1
#: Remainders that one buffer packs together, and the ids (4 bytes each) that they may hold.
BUFFER, BUFFER_IDS = 1 << 16, 1 << 24
#: Gaps of fewer ids stay as padding: filling them would cut more than it saves.
LEAST_GAP = 8
PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long, ids binary"


def tokenizer_path() -> str:
    from tallspan import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


class Encoder:
    """Ids of texts as little-endian 32-bit bytes, by the vocabulary file of `tokenizers`.

    If the file's merges are numbered in their order, byte-pair merging by rank gives
    the same ids and is several times faster; this is checked when the file is read.
    Texts that hold an added token, and other vocabularies, go through `tokenizers`.
    """

    def __init__(self, path: str):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        from tokenizers import Tokenizer

        self.whole = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        self.added = [t["content"] for t in spec.get("added_tokens", [])]
        self.ranked = self._ranked(spec)

    @staticmethod
    def _ranked(spec: dict):
        from tallspan import _tokenizer_assets
        import tiktoken

        model, pre = spec["model"], spec.get("pre_tokenizer") or {}
        plain = pre.get("type") == "ByteLevel" and not pre.get("add_prefix_space") and pre.get("use_regex", True) and not spec.get("normalizer")
        if model.get("type") != "BPE" or not plain or model.get("unk_token") or model.get("dropout"):
            return None
        # the byte-level alphabet: printable bytes stand for themselves, others follow from 256 on
        printable = [*range(33, 127), *range(161, 173), *range(174, 256)]
        other = [b for b in range(256) if b not in printable]
        byte = {chr(b): b for b in printable} | {chr(256 + i): b for i, b in enumerate(other)}
        added = {t["content"] for t in spec.get("added_tokens", [])}
        ranks = {bytes(byte[c] for c in token): i for token, i in model["vocab"].items() if token not in added}
        merged = ["".join(m) if isinstance(m, list) else m.replace(" ", "") for m in model["merges"]]
        if [model["vocab"][m] for m in merged] != list(range(256, 256 + len(merged))):
            return None
        return tiktoken.Encoding("ranked", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def ids(self, text: str) -> bytes:
        if self.ranked is None or any(a in text for a in self.added):
            return np.asarray(self.whole.encode(text, add_special_tokens=False).ids, dtype="<u4").tobytes()
        return self.ranked.encode_to_numpy(text, disallowed_special=()).astype("<u4").tobytes()


class CapacityTree:
    """Segment tree over remaining capacities 0..size: the least one that still has an open window."""

    def __init__(self, size: int):
        self.leaves = 1 << size.bit_length()
        self.count = [0] * (2 * self.leaves)
        self.open: list[list[int]] = [[] for _ in range(size + 1)]

    def add(self, capacity: int, window: int) -> None:
        self.open[capacity].append(window)
        self._change(capacity, 1)

    def tightest(self, need: int) -> tuple[int, int] | None:
        """Takes out the window with the least capacity that is need or more."""
        at = need + self.leaves
        if not self.count[at]:
            while at > 1 and (at & 1 or not self.count[at + 1]):
                at >>= 1
            if at <= 1:
                return None
            at += 1
            while at < self.leaves:
                at = 2 * at if self.count[2 * at] else 2 * at + 1
        capacity = at - self.leaves
        self._change(capacity, -1)
        return capacity, self.open[capacity].pop()

    def _change(self, capacity: int, by: int) -> None:
        at = capacity + self.leaves
        while at:
            self.count[at] += by
            at >>= 1


def best_fit_decreasing(sizes: list[int], window: int = WINDOW) -> list[list[int]]:
    """Windows as lists of piece numbers."""
    tree, windows = CapacityTree(window), []
    for i in sorted(range(len(sizes)), key=lambda i: (-sizes[i], i)):
        if found := tree.tightest(sizes[i]):
            room, at = found
            windows[at].append(i)
        else:
            room, at = window, len(windows)
            windows.append([i])
        if room > sizes[i]:
            tree.add(room - sizes[i], at)
    return windows


def filled(sizes: list[int], window: int = WINDOW, least_gap: int = LEAST_GAP) -> Iterator[list[tuple[int, int, int]]]:
    """Sequences of (piece, start in it, length), after gaps are filled and the rest is cut at powers of two."""
    packs = [[(i, 0, sizes[i]) for i in w] for w in best_fit_decreasing(sizes, window)]
    fill = [sum(x[2] for x in p) for p in packs]
    order = sorted(range(len(packs)), key=lambda k: fill[k])
    gaps = [k for k in reversed(order) if window - fill[k] >= least_gap]
    spare: list[tuple[int, int, int]] = []
    low, taken = 0, set()
    for k in gaps:
        if k in taken:
            break
        room = window - fill[k]
        while room:
            if not spare:
                while low < len(order) and (order[low] in taken or order[low] == k):
                    low += 1
                if low >= len(order) or fill[order[low]] >= fill[k]:
                    break
                taken.add(order[low])
                spare = list(packs[order[low]])
            piece, start, size = spare.pop()
            use = min(room, size)
            packs[k].append((piece, start, use))
            room -= use
            if size > use:
                spare.append((piece, start + use, size - use))
        if room:
            break
    last = [order[j] for j in range(len(order)) if order[j] not in taken and window - fill[order[j]] >= least_gap and sum(x[2] for x in packs[order[j]]) < window - least_gap]
    for k in range(len(packs)):
        if k not in taken and k not in last:
            yield packs[k]
    for rest in [packs[k] for k in last] + [spare]:
        total = sum(x[2] for x in rest)
        rest = list(rest)
        while total:
            room = 1 << (total.bit_length() - 1)
            total -= room
            out = []
            while room:
                piece, start, size = rest.pop(0)
                use = min(room, size)
                out.append((piece, start, use))
                room -= use
                if size > use:
                    rest.insert(0, (piece, start + use, size - use))
            yield out


def packed(docs: DataFrame, path: str | None = None, window: int = WINDOW, buffer: int = BUFFER, buffer_ids: int = BUFFER_IDS) -> DataFrame:
    """Pieces of documents with their place in a sequence, and their ids."""
    path = path or tokenizer_path()

    def pack(batches):
        encode = Encoder(path)
        part = (TaskContext.get().partitionId() if TaskContext.get() else 0) << 36
        serial = held = 0
        waiting: list[tuple] = []

        def batch(rows):
            return pa.record_batch([pa.array([r[j] for r in rows], pa.binary() if j == 7 else pa.int64()) for j in range(8)], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset", "ids"])

        def flush():
            nonlocal serial, held
            out = []
            for seq in filled([len(x[2]) // 4 for x in waiting], window):
                offset = 0
                for i, start, size in seq:
                    doc, base, ids, total = waiting[i]
                    own = ids[4 * start : 4 * (start + size)]
                    out.append((doc, base + start, size, zlib.crc32(own), total, part + serial, offset, own))
                    offset += size
                serial += 1
                if len(out) >= 4096:
                    yield batch(out)
                    out = []
            if out:
                yield batch(out)
            waiting.clear()
            held = 0

        end = END_ID.to_bytes(4, "little")

        def encoded(b):
            for rows, _, offsets in text_slabs([b], slab_bytes=1 << 20):
                texts = rows.column("text").fill_null("").to_pylist()
                yield from zip(rows.column("doc_id").to_pylist(), (encode.ids(t) + end for t in texts))

        for b in batches:
            out = []
            for doc, ids in encoded(b):
                total = len(ids) // 4
                full = total // window
                for w in range(full):
                    own = ids[4 * w * window : 4 * (w + 1) * window]
                    out.append((doc, w * window, window, zlib.crc32(own), total, part + serial, 0, own))
                    serial += 1
                if total % window:
                    waiting.append((doc, full * window, ids[4 * full * window :], total))
                    held += total % window
                if len(out) >= 1024:
                    yield batch(out)
                    out = []
                if len(waiting) >= buffer or held >= buffer_ids:
                    yield from flush()
            if out:
                yield batch(out)
        yield from flush()

    return docs.selectExpr("cast(doc_id as long) as doc_id", "cast(text as string) as text").mapInArrow(pack, PIECES)


def op1_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("ids")
