"""Removal of long repeated word sequences by recompression.

Words get global names (64-bit, from their letters alone). Each round first names runs: a
maximal run of one symbol becomes a symbol of its own. Then symbols are split in two halves
by a bit of their name, and every neighbouring pair of a left and a right symbol is replaced
by the pair's name; such pairs never overlap. Names are functions of what they stand for, so
one name means one word sequence in all documents and no round needs a join. With every
symbol goes the stretch of words that it depends on: wherever those words stand, the symbol
stands, so equal word sequences have equal symbols everywhere but at their rims.

A window of 13 words is found by its symbols: of the symbols of the second round whose
stretch lies within it (of the first round if there is none, of the window itself if there
is none of these) that of least name, with its stretch, is the window's key. Equal windows
have equal keys wherever they stand. Keys that two documents share reveal possible repeats;
the windows under shared keys are verified by their own names, and a word goes if a window
over it also starts in a document with a smaller id. Symbols of a third round depend on more
than 13 words, but for a few; a symbol alone, without its stretch, is of 1.7 words on average
and stands in nearly every document: that is why the stretch belongs to the key.

What a slab of documents can settle by itself (a key that two of its documents share, a
window that an earlier one of its documents has) it does not send, so a passage of very
many documents sends one entry a slab. Entries travel as packed bytes, dealt by name.

Defined results: a null text has no words; documents of fewer words than a window keep
all of them; windows are judged on the input; repeats within one document, and between
rows of one id, stay; rows without an id lose nothing and take nothing from others; an
empty table gives no rows; all other columns of documents stay, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StringType, StructField, StructType

from .kernel import SPACED_WORD, mix, text_slabs, unused, window_starts, windows, words

#: Words of a window.
WINDOW = 13
#: Rounds of naming runs and pairs.
ROUNDS = 2
U64 = np.uint64
_SENT = "bucket int, kind int, base long, docs binary, names binary"
_RUN, _PAIR, _PLACE = U64(0x51ED270B27B4F3CF), U64(0x9FB21C651E98DF25), 0xA0761D6478BD642F


@dataclass
class Symbols:
    """Symbols after a round: first word and end, name, and the words (from lo, before hi) that each depends on.

    At a document's rim there is no saying what would stand beyond: lo is below 0, or hi beyond all words.
    """

    start: np.ndarray
    end: np.ndarray
    name: np.ndarray
    lo: np.ndarray
    hi: np.ndarray


def symbols(names: np.ndarray, of_doc: np.ndarray, rounds: int = ROUNDS) -> list[Symbols]:
    """The symbols of a slab's words after each round of naming runs, then pairs."""
    n = len(names)
    beyond = 1 << 40
    start = np.arange(n)
    end, lo, hi = start + 1, start, start + 1
    doc = np.searchsorted(of_doc, start, side="right")
    out = []
    for r in range(1, rounds + 1):
        # a border of runs depends on the symbols at either side; joins a run to its neighbours' words
        head = np.ones(len(names), bool)
        head[1:] = (names[1:] != names[:-1]) | (doc[1:] != doc[:-1])
        first = np.flatnonzero(head)
        last = np.append(first[1:], len(names)) - 1
        before, after = np.maximum(first - 1, 0), np.minimum(last + 1, len(names) - 1)
        whole_lo = np.where((first > 0) & (doc[before] == doc[first]), lo[before], -beyond)
        whole_hi = np.where((last + 1 < len(names)) & (doc[after] == doc[first]), hi[after], beyond)
        size = last - first + 1
        names = np.where(size > 1, mix(names[first] * _RUN + size.astype(U64)), names[first])
        start, end, doc, lo, hi = start[first], end[last], doc[first], np.minimum(lo[first], whole_lo), np.maximum(hi[last], whole_hi)
        # pairs; a symbol's rims depend on itself and its neighbours
        right = (mix(names + U64(r)) & U64(1)).astype(bool)
        near = doc[1:] == doc[:-1]
        pair = np.append(~right[:-1] & right[1:] & near, False)
        rim_lo = np.concatenate(([-beyond], np.where(near, np.minimum(lo[:-1], lo[1:]), -beyond), [-beyond]))
        rim_hi = np.concatenate(([beyond], np.where(near, np.maximum(hi[:-1], hi[1:]), beyond), [beyond]))
        first = np.flatnonzero(np.concatenate(([True], ~pair[:-1])))
        last = first + pair[first]
        joined = mix(names[first] * _PAIR + mix(names[last] + U64(r)))
        names = np.where(pair[first], joined, names[first])
        lo, hi = np.minimum(rim_lo[first], rim_lo[last + 1]), np.maximum(rim_hi[first], rim_hi[last + 1])
        start, end, doc = start[first], end[last], doc[first]
        out.append(Symbols(start, end, names, lo, hi))
    return out


def _stretches(names: np.ndarray):
    """Names of word stretches, given by their first words and ends, from one running sum."""
    step = np.full(len(names) + 1, _PLACE, U64)
    step[0] = 1
    back = np.full(len(names) + 1, pow(_PLACE, -1, 1 << 64), U64)
    back[0] = 1
    up, down = np.multiply.accumulate(step), np.multiply.accumulate(back)
    total = np.concatenate((np.zeros(1, U64), np.cumsum(names * up[:-1], dtype=U64)))
    return lambda lo, hi: mix((total[hi] - total[lo]) * down[lo] + (hi - lo).astype(U64))


def window_keys(names: np.ndarray, of_doc: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Places of all windows and the key of each."""
    n = len(names)
    ok = np.flatnonzero(window_starts(of_doc, WINDOW)) if n else np.zeros(0, np.int64)
    if not len(ok):
        return ok, np.zeros(0, U64)
    of, none = _stretches(names), U64(2**64 - 1)
    key = np.full(n, none)
    missing = ok
    for s in reversed(symbols(names, of_doc)):
        inside = np.flatnonzero(s.hi - s.lo <= WINDOW)
        lo, hi = s.lo[inside], s.hi[inside]
        named = mix(s.name[inside] + of(lo, hi)) >> U64(1)
        least = np.full(n, none)
        for back in range(WINDOW):  # the windows that a stretch lies in
            at = lo - back
            use = (at >= 0) & (hi <= at + WINDOW)
            if not use.any():
                break
            np.minimum.at(least, at[use], named[use])
        key[missing] = least[missing]
        missing = missing[key[missing] == none]
    key[missing] = of(missing, missing + WINDOW) >> U64(1)  # of the window itself
    return ok, key[ok]


def _names48(keys: np.ndarray) -> np.ndarray:
    return mix(keys) & U64((1 << 48) - 1)


def _sent(docs: np.ndarray, names: np.ndarray, width: int, kinds: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Entries as one row for each bucket and kind: offsets of ids from a base, names in so many bytes."""
    bucket = (names % U64(buckets)).astype(np.int64)
    order = np.lexsort((docs, kinds, bucket))
    docs, names, kinds, bucket = docs[order], names[order], kinds[order], bucket[order]
    cut = np.flatnonzero(np.concatenate(([True], (bucket[1:] != bucket[:-1]) | (kinds[1:] != kinds[:-1])))) if len(docs) else np.zeros(0, np.int64)
    base = int(docs.min()) if len(docs) else 0
    small = len(docs) == 0 or int(docs.max()) - base < 1 << 32
    off = (docs - base).astype("<u4") if small else docs.astype("<i8")
    raw = names.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :width]
    ends = np.append(cut[1:], len(docs))
    pairs = list(zip(cut.tolist(), ends.tolist()))
    return pa.record_batch(
        [pa.array(bucket[cut], pa.int32()), pa.array(kinds[cut] if small else kinds[cut] + 2, pa.int32()), pa.array([base] * len(pairs), pa.int64()), pa.array([off[a:b].tobytes() for a, b in pairs], pa.binary()), pa.array([raw[a:b].tobytes() for a, b in pairs], pa.binary())],
        names=["bucket", "kind", "base", "docs", "names"],
    )


def _received(table: pa.Table, width: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Ids, names and kinds of all entries."""
    docs, names, kinds = [], [], []
    for kind, base, d, w in zip(table.column("kind").to_pylist(), table.column("base").to_pylist(), table.column("docs").to_pylist(), table.column("names").to_pylist()):
        docs.append(np.frombuffer(d, "<u4").astype(np.int64) + base if kind < 2 else np.frombuffer(d, "<i8"))
        raw = np.zeros((len(w) // width, 8), np.uint8)
        raw[:, :width] = np.frombuffer(w, np.uint8).reshape(-1, width)
        names.append(raw.view("<u8").ravel())
        kinds.append(np.full(len(docs[-1]), kind % 2))
    return np.concatenate(docs), np.concatenate(names), np.concatenate(kinds)


_TOLD = "part int, docs binary, names binary"


def _by_part(docs: np.ndarray, names: np.ndarray, parts: int) -> pa.Table:
    """Told entries as one row for each part of the documents."""
    part = (mix(docs.astype(np.int64).view(U64)) % U64(parts)).astype(np.int64)
    order = np.argsort(part, kind="stable")
    docs, names, part = docs[order], names[order], part[order]
    cut = np.flatnonzero(np.concatenate(([True], part[1:] != part[:-1]))) if len(docs) else np.zeros(0, np.int64)
    pairs = list(zip(cut.tolist(), np.append(cut[1:], len(docs)).tolist()))
    return pa.table([pa.array(part[cut], pa.int32()), pa.array([docs[a:b].astype("<i8").tobytes() for a, b in pairs], pa.binary()), pa.array([names[a:b].astype("<u8").tobytes() for a, b in pairs], pa.binary())], names=["part", "docs", "names"])


def _by_doc(table: pa.Table) -> pa.Table:
    """One row for each document of a part, with all that it is told."""
    docs = np.concatenate([np.frombuffer(x, "<i8") for x in table.column("docs").to_pylist()])
    names = np.concatenate([np.frombuffer(x, "<u8") for x in table.column("names").to_pylist()])
    order = np.argsort(docs, kind="stable")
    docs, names = docs[order], names[order]
    cut = np.flatnonzero(np.concatenate(([True], docs[1:] != docs[:-1])))
    ends = np.append(cut[1:], len(docs))
    return pa.table([pa.array(docs[cut], pa.int64()), pa.array([names[a:b].tobytes() for a, b in zip(cut.tolist(), ends.tolist())], pa.binary())], names=["_id", "_names"])


def _groups(docs: np.ndarray, names: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Order by name and id, first places of the names, and for each entry its name's number and least id."""
    order = np.lexsort((docs, names))
    first = np.concatenate(([True], names[order][1:] != names[order][:-1]))
    group = np.cumsum(first) - 1
    return order, first, group, docs[order][first][group]


def _key_entries(buckets: int, doc_at: int):
    """Documents to entries: kind 0 asks whether a key is shared; kind 1 says that it is, for the row's document."""

    def run(batches):
        for rows, data, offsets in text_slabs(batches):
            ids = rows.column(doc_at).to_numpy(zero_copy_only=False)
            _, _, names, of_doc = words(data, offsets, SPACED_WORD)
            at, keys = window_keys(names, of_doc)
            if not len(at):
                continue
            doc = ids[np.searchsorted(of_doc, at, side="right") - 1].astype(np.int64)
            new = np.concatenate(([True], (keys[1:] != keys[:-1]) | (doc[1:] != doc[:-1])))
            doc, key = doc[new], _names48(keys[new])
            order, first, group, least = _groups(doc, key)
            shared = np.zeros(int(group[-1]) + 1, bool)
            np.logical_or.at(shared, group, doc[order] != least)
            shared = shared[group]
            ask = first & ~shared
            # of a key that the slab shares two go on, so that others learn of it, and all of them are told
            both = shared & (first | np.append(first[1:], True))
            sent = ask | both
            yield _sent(np.concatenate((doc[order][sent], doc[order][shared])), np.concatenate((key[order][sent], key[order][shared])), 6, np.repeat([0, 1], [int(sent.sum()), int(shared.sum())]), buckets)

    return run


def _shared_keys(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Documents and the keys that they share with others."""
    docs, names, kinds = _received(table, 6)
    told = kinds == 1
    d, n = docs[~told], names[~told]
    if len(d):
        order, first, group, least = _groups(d, n)
        many = np.zeros(int(group[-1]) + 1, bool)
        np.logical_or.at(many, group, d[order] != least)
        pick = many[group]
        d, n = d[order][pick], n[order][pick]
    return np.concatenate((docs[told], d)), np.concatenate((names[told], n))


def _window_entries(buckets: int, doc_at: int):
    """Documents with shared keys to entries: kind 0 asks for the least id of a window; kind 1 says that the row's document is not it."""

    def run(batches):
        for rows, data, offsets in text_slabs(batches):
            ids = rows.column(doc_at).to_numpy(zero_copy_only=False)
            _, _, names, of_doc = words(data, offsets, SPACED_WORD)
            at, keys = window_keys(names, of_doc)
            if not len(at):
                continue
            row = np.searchsorted(of_doc, at, side="right") - 1
            key = _names48(keys)
            parts = [np.frombuffer(x or b"", "<u8") for x in rows.column(rows.num_columns - 1).to_pylist()]
            told = np.concatenate(parts)
            told_row = np.repeat(np.arange(len(parts)), [len(x) for x in parts])
            salt = lambda r, k: mix(k + r.astype(U64) * U64(0xE7037ED1A0B428DB))
            pick = np.isin(salt(row, key), salt(told_row, told))
            if not pick.any():
                continue
            name = windows(names, WINDOW)[at[pick]]
            doc = ids[row[pick]].astype(np.int64)
            order, first, _, least = _groups(doc, name)
            d, n = doc[order], name[order]
            new = np.concatenate(([True], (n[1:] != n[:-1]) | (d[1:] != d[:-1])))
            gone = new & (d != least)
            yield _sent(np.concatenate((d[first], d[gone])), np.concatenate((n[first], n[gone])), 8, np.repeat([0, 1], [int(first.sum()), int(gone.sum())]), buckets)

    return run


def _later_windows(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """Documents and their windows that a document with a smaller id has."""
    docs, names, kinds = _received(table, 8)
    told = kinds == 1
    d, n = docs[~told], names[~told]
    if len(d):
        order, _, _, least = _groups(d, n)
        pick = d[order] != least
        d, n = d[order][pick], n[order][pick]
    return np.concatenate((docs[told], d)), np.concatenate((names[told], n))


def _per_doc(entries: DataFrame, settle, parts: int) -> DataFrame:
    """What each document is told. Buckets and parts of documents exchange one row for each pair of them."""

    def told(table: pa.Table) -> pa.Table:
        return _by_part(*settle(table), parts)

    return entries.groupBy("bucket").applyInArrow(told, _TOLD).groupBy("part").applyInArrow(_by_doc, "_id long, _names binary")


def _cutter(text_at: int, kept_as_is: bool, names: list[str]):
    def run(batches):
        for rows, data, offsets in text_slabs(batches):
            told = rows.column(rows.num_columns - 1).to_pylist()
            _, _, word, of_doc = words(data, offsets, SPACED_WORD)
            name = windows(word, WINDOW)
            column = rows.column(text_at)
            raw, n_removed, kept = data.tobytes(), [], []
            for i, own in enumerate(told):
                a, b = int(of_doc[i]), int(of_doc[i + 1])
                gone = 0
                if own and b - a >= WINDOW:
                    hit = np.isin(name[a : b - WINDOW + 1], np.frombuffer(own, "<u8"))
                    edge = np.zeros(b - a + 1, np.int32)
                    edge[: len(hit)] += hit
                    edge[WINDOW : WINDOW + len(hit)] -= hit
                    stay = np.cumsum(edge)[:-1] == 0
                    gone = int(b - a - stay.sum())
                if gone or not kept_as_is:
                    own_words = raw[offsets[i] : offsets[i + 1]].split()
                    kept.append(b" ".join(compress(own_words, stay.tolist()) if gone else own_words).decode())
                else:
                    kept.append(column[i].as_py())
                n_removed.append(gone)
            yield pa.record_batch([*(c for j, c in enumerate(rows.columns[:-1]) if j != text_at), pa.array(kept, pa.string()), pa.array(np.diff(of_doc), pa.int64()), pa.array(n_removed, pa.int64())], names=[*(x for j, x in enumerate(rows.schema.names[:-1]) if j != text_at), *names])

    return run


#: What repeats_removed returns: the words that stay, joined by one space, and counts of all and of the removed words.
RESULT = ("_kept", "_n_words", "_n_removed")


def repeats_removed(docs: DataFrame, kept_as_is: bool = False, result: tuple[str, str, str] = RESULT) -> DataFrame:
    """docs without its text, and the words that stay and both counts under the names in result.

    With kept_as_is a text that loses nothing stays as it was. The names must not be among docs' columns.
    """
    spark = docs.sparkSession
    if clash := {c.lower() for c in docs.columns} & set(result):
        raise ValueError(f"columns {sorted(clash)} are taken; give other names")
    doc, own, told = (unused(docs, x) for x in ("_doc", "_id", "_names"))
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    # a cast to the type it has would leave a trace in one of two plans of the documents, which then share no exchange
    typed = docs if dict(docs.dtypes)["text"] == "string" else docs.withColumn("text", F.col("text").cast("string"))
    typed = typed.withColumn(doc, F.col("doc_id").cast("long"))
    known = typed.where(F.col(doc).isNotNull())
    doc_at, text_at = typed.columns.index(doc), typed.columns.index("text")
    keys = _per_doc(known.select("text", doc).mapInArrow(_key_entries(parts, 1), _SENT), _shared_keys, parts).toDF(own, told)
    # all columns go along, so both joins read one exchange of the documents
    marked = known.join(keys, F.col(doc) == F.col(own)).drop(own)
    later = _per_doc(marked.mapInArrow(_window_entries(parts, doc_at), _SENT), _later_windows, parts).toDF(own, told)
    joined = known.join(later, F.col(doc) == F.col(own), "left").drop(own).union(typed.where(F.col(doc).isNull()).withColumn(told, F.lit(None).cast("binary")))
    schema = StructType([*joined.drop(told, "text").schema.fields, StructField(result[0], StringType()), StructField(result[1], LongType()), StructField(result[2], LongType())])
    return joined.mapInArrow(_cutter(text_at, kept_as_is, list(result)), schema).drop(doc)


def without_repeats(docs: DataFrame) -> DataFrame:
    """docs with repeated passages cut from the texts; documents of which nothing is left go. n_chars follows the text."""
    kept, n, removed = result = tuple(unused(docs, x) for x in RESULT)
    cut = repeats_removed(docs, kept_as_is=True, result=result).where((F.col(removed) == 0) | (F.col(kept) != "")).withColumn("text", F.col(kept))
    if "n_chars" in docs.columns:
        cut = cut.withColumn("n_chars", F.when(F.col(removed) > 0, F.length("text")).otherwise(F.col("n_chars")).cast(docs.schema["n_chars"].dataType))
    return cut.select(*docs.columns)


def op6_substrings(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return repeats_removed(docs).select("doc_id", F.col("_n_words").alias("n_words"), F.col("_n_removed").alias("n_removed"), F.sha2("_kept", 256).alias("kept_sha256"))
