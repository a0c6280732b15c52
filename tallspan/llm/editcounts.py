"""Token counts that follow edits.

A document is its pre-tokens, held as leaves of a segment tree that sums characters and
tokens. A tokenizer's added tokens are cut out of the text before its pattern is matched,
and are pre-tokens of their own. An edit is found by its character offset through those sums. Matching restarts at
the last pre-token that the edit, or what the pattern looks ahead at, can reach, and ends
at the first border behind the edit that was a border before; only the pre-tokens between
are encoded again, and only the sums above them change.

Defined results: a null or empty text has no tokens; null edits are none; an edit outside
the text is moved to its nearest end; edits apply in their order, each on the result of
the one before; an empty table gives no rows; rows that repeat an id are counted each;
texts of any length are held whole, one at a time; other columns are ignored.
"""

from __future__ import annotations

import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .kernel import text_slabs
from .packing import Encoder, tokenizer_path

#: Characters beyond its end that the pattern can look at before it settles a pre-token; an added token reaches further by its length.
AHEAD = 3
#: Pre-tokens whose counts a worker keeps.
KEPT = 600_000


class Counter(dict):
    """Tokens of a pre-token."""

    def __init__(self, path: str):
        from tallspan import _tokenizer_assets

        super().__init__()
        self.encoder = Encoder(path)
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)
        added = sorted(self.encoder.added, key=len, reverse=True)
        self.added = regex.compile("(" + "|".join(map(regex.escape, added)) + ")") if added else None
        self.ahead = AHEAD + max(map(len, added), default=0)

    def pre_tokens(self, text: str) -> list[str]:
        """The pre-tokens of a text, in order; together they are the text."""
        if self.added is None or not self.added.search(text):
            return self.pattern.findall(text)
        parts = self.added.split(text)
        return [t for k, x in enumerate(parts) for t in ([x] if k % 2 else self.pattern.findall(x))]

    def __missing__(self, token: str) -> int:
        n = len(self.encoder.ids(token)) // 4
        if len(self) >= KEPT:
            self.clear()
        self[token] = n
        return n


class EditableText:
    """Pre-tokens of a text under a segment tree. A leaf holds the pre-tokens of one place; after an edit that may be several or none."""

    def __init__(self, text: str, counter: Counter):
        self.counter = counter
        self._build(counter.pre_tokens(text))
        self.encoded = 0

    def _build(self, tokens: list[str]) -> None:
        self.leaves: list[list[str]] = [[t] for t in tokens]
        self.size = 1 << max(0, (len(tokens) - 1).bit_length())
        pad = [0] * (self.size - len(tokens))
        levels_c, levels_t = [[len(t) for t in tokens] + pad], [list(map(self.counter.__getitem__, tokens)) + pad]
        while len(levels_c[-1]) > 1:
            for levels in (levels_c, levels_t):
                x = levels[-1]
                levels.append([a + b for a, b in zip(x[::2], x[1::2])])
        # node 1 is the root; node i has the children 2i and 2i + 1
        self.chars = [0] + [x for level in reversed(levels_c) for x in level]
        self.tokens = [0] + [x for level in reversed(levels_t) for x in level]

    @property
    def n_tokens(self) -> int:
        return self.tokens[1] if self.leaves else 0

    @property
    def n_chars(self) -> int:
        return self.chars[1] if self.leaves else 0

    def text(self) -> str:
        return "".join(t for leaf in self.leaves for t in leaf)

    def _leaf_at(self, at: int) -> tuple[int, int]:
        """The leaf that holds a character, and where the leaf starts."""
        node, before = 1, 0
        while node < self.size:
            node *= 2
            if at >= before + self.chars[node]:
                before += self.chars[node]
                node += 1
        return node - self.size, before

    def _set(self, leaf: int, tokens: list[str]) -> None:
        self.leaves[leaf] = tokens
        node = leaf + self.size
        chars, count = sum(map(len, tokens)), sum(map(self.counter.__getitem__, tokens))
        dc, dt = chars - self.chars[node], count - self.tokens[node]
        while node and (dc or dt):
            self.chars[node] += dc
            self.tokens[node] += dt
            node >>= 1

    def edit(self, start: int, stop: int, put: str) -> int:
        """Replaces characters start..stop by put; the count after it."""
        n = self.n_chars
        start = min(max(start, 0), n)
        stop = min(max(stop, start), n)
        if not n:
            self._build(self.counter.pre_tokens(put))
            self.encoded += len(self.leaves)
            return self.n_tokens
        # pre-tokens that end so far before the edit cannot change
        first, at = self._leaf_at(min(max(0, start - self.counter.ahead), n - 1))
        last, old, old_ends = first, "", []
        more = 1
        while True:
            while last < len(self.leaves) and (at + len(old) < stop or more):
                for t in self.leaves[last]:
                    old += t
                    old_ends.append(len(old))
                last += 1
                more = max(0, more - 1)
            fresh = old[: start - at] + put + old[stop - at :]
            moved = len(fresh) - len(old)
            borders = {e + moved for e in old_ends if at + e >= stop}
            fixed = max(0, start - at) + len(put)
            tokens, ends, met = [], 0, None
            for t in self.counter.pre_tokens(fresh + self._peek(last)):
                if ends + len(t) > len(fresh):
                    break
                tokens.append(t)
                ends += len(t)
                if ends >= fixed and ends in borders:
                    met = ends
                    break
            if met is None and last >= len(self.leaves):
                met = len(fresh)  # the text's end is a border
            if met is not None:
                break
            more = last - first
        self.encoded += len(tokens)
        kept = [t for e, t in zip(old_ends, (t for k in range(first, last) for t in self.leaves[k])) if e + moved > met]
        for k in range(first + 1, last):
            self._set(k, [])
        self._set(first, tokens + kept)
        return self.n_tokens

    def _peek(self, leaf: int) -> str:
        out = ""
        while leaf < len(self.leaves) and len(out) < self.counter.ahead:
            out += "".join(self.leaves[leaf])
            leaf += 1
        return out[: self.counter.ahead]


def edited_counts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """Counts before and after each document's `edits` (array of start, stop, put), and the work done."""
    path = path or tokenizer_path()

    def run(batches):
        counter = Counter(path)
        for rows, _, _ in text_slabs(batches):
            out = []
            for doc, text, edits in zip(rows.column("doc_id").to_pylist(), rows.column("text").fill_null("").to_pylist(), rows.column("edits").to_pylist()):
                own = EditableText(text, counter)
                before, leaves = own.n_tokens, len(own.leaves)
                for e in edits or []:
                    if e is not None:
                        own.edit(e["start"] or 0, e["stop"] if e["stop"] is not None else e["start"] or 0, e["put"] or "")
                out.append((doc, leaves, before, own.n_tokens, own.encoded))
            yield pa.record_batch([pa.array(c, pa.int64()) for c in zip(*out)], names=["doc_id", "n_pre_tokens", "n_tokens", "n_tokens_edited", "n_encoded"])

    return docs.selectExpr("cast(doc_id as long) as doc_id", "cast(text as string) as text", "edits").mapInArrow(run, "doc_id long, n_pre_tokens long, n_tokens long, n_tokens_edited long, n_encoded long")


#: Three edits of every document: a cut, an insertion and a replacement, at its quarters.
EDITS = """array(
    named_struct('start', cast(length(text) div 4 as int), 'stop', cast(length(text) div 4 + 7 as int), 'put', ''),
    named_struct('start', cast(length(text) div 2 as int), 'stop', cast(length(text) div 2 as int), 'put', ' it''s an edit:  42 '),
    named_struct('start', cast(3 * length(text) div 4 as int), 'stop', cast(3 * length(text) div 4 + 12 as int), 'put', substring(text, 1, 12)))"""


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return edited_counts(docs.withColumn("text", F.coalesce("text", F.lit(""))).withColumn("edits", F.expr(EDITS)))
