"""Toxicity scores from a lexicon trie, Levenshtein automata and context windows.

The lexicon is learned from a bounded sample of labelled rows: trie nodes (word
beginnings or whole words) that stand almost only in toxic documents enter it; near copies
in the sample count once. Words of the documents are looked up in that trie. Words that it
does not hold are run as Levenshtein automata against the trie of all sampled words that
nodes cover, and of the nodes as beginnings, which catches misspellings; symbols that stand for letters are read as those letters first. A
hit between quotation marks within its context window is a quotation, not abuse. The
chance that a document is toxic given each kind of hit is estimated on the same sample.

Defined results: a null or empty text, or one without hits, scores the sample's share of
toxic rows among those without hits; without usable labels every score is 0. Labels or
documents whose id is null, and labels without a value, are not learned from; an id that
repeats in labels is toxic if any of its rows is; every row of documents is scored; other
columns are ignored.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from .kernel import mix, release, text_slabs, unused, windows

#: Labelled rows that the lexicon is learned from, at most: those of least hash.
TRAIN_ROWS = 8_000
#: Chance that any node enters the lexicon by accident, and rows that a node must stand in to be tried.
ACCIDENT, LEAST_ROWS = 0.01, 3
#: Lengths of word beginnings that are tried as nodes.
NODE_SIZES = range(3, 11)
#: Score from which a document counts as toxic.
TOXIC = 0.7
#: Words on either side in which quotation marks are looked for.
CONTEXT = 12
#: Words that a worker remembers as clean.
KEPT_WORDS = 300_000
#: Symbols and digits that stand for letters.
LOOKALIKES = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "$": "s", "@": "a", "!": "i"}
#: Marks that open and close a quotation.
OPENING, CLOSING = "\"“«„‘‹", "\"”»“’›"
_EDGE = re.compile(r"^[^\w$@]+|[^\w]+$")


def distance_limit(term: str) -> int:
    """Edits that a misspelling of a term may have."""
    return 0 if len(term) < 5 else 1 if len(term) < 9 else 2


class TermTrie:
    """Terms as a trie that a word's Levenshtein automaton walks: insertions, deletions, substitutions and swaps of neighbours.

    Beginnings are terms that any beginning of the word may stand for.
    """

    def __init__(self, terms, beginnings=()):
        self.root: dict = {}
        for t in filter(distance_limit, terms):
            node = self.root
            for c in t:
                node = node.setdefault(c, {})
            node[""] = t
        for t in filter(distance_limit, beginnings):
            node = self.root
            for c in t:
                node = node.setdefault(c, {})
            node["*"] = t
        self.most = max(map(distance_limit, [*terms, *beginnings]), default=0)

    def near(self, word: str) -> list[tuple[int, str]]:
        """(edits, term) of all terms within their limits, then of beginnings, which are marked *.

        A state holds the automaton's edits for the word's places within the limit around the depth only.
        """
        k, n, found = self.most, len(word), []
        if not k:
            return []
        far, wide = k + 1, 2 * k + 1
        # state[b] belongs to the place depth - k + b in the word
        stack = [(self.root, 0, [b - k if b >= k else far for b in range(wide)], None, "")]
        while stack:
            node, depth, row, before, last = stack.pop()
            for c, child in node.items():
                if c == "":
                    end = n - depth + k
                    if 0 <= end < wide and row[end] <= distance_limit(child):
                        found.append((row[end], child))
                    continue
                if c == "*":
                    if (least := min(row)) <= distance_limit(child):
                        found.append((least, child + "*"))
                    continue
                new, live = [far] * wide, False
                for b in range(wide):
                    j = depth + 1 - k + b
                    if j < 0 or j > n:
                        continue
                    x = (row[b + 1] if b + 1 < wide else far) + 1
                    if b and new[b - 1] + 1 < x:
                        x = new[b - 1] + 1
                    if j:
                        y = row[b] + (word[j - 1] != c)
                        if y < x:
                            x = y
                        if before is not None and j > 1 and word[j - 1] == last and word[j - 2] == c and before[b] + 1 < x:
                            x = before[b] + 1
                    if x <= k:
                        new[b] = x
                        live = True
                if live:
                    stack.append((child, depth + 1, new, row, c))
        return sorted(found, key=lambda x: (x[1].endswith("*"), x))


def deletions(word: str, limit: int) -> set[str]:
    """What is left of a word after so many letters are taken out, or fewer: two words within the limit have one in common."""
    out = {word}
    last = out
    for _ in range(limit):
        last = {w[:i] + w[i + 1 :] for w in last for i in range(len(w))}
        out = out | last
    return out


def _any_of(pieces: set[str]) -> re.Pattern:
    """Matches where any of the pieces stands; nowhere if there are none."""
    return re.compile("|".join(map(re.escape, sorted(pieces))) or r"(?!)")


class Lexicon:
    """Learned nodes, terms and chances; says how likely abuse is given a word."""

    def __init__(self, nodes: set[str], terms: list[str], odds: dict, known_clean: set[str], base: float):
        self.nodes, self.odds, self.known_clean, self.base = nodes, odds, known_clean, base
        self.sizes = sorted({len(x) for x in nodes if not x.endswith("\0")})
        beginnings = [x for x in nodes if not x.endswith("\0") and distance_limit(x)]
        self.trie = TermTrie(terms, beginnings)
        # what a term's misspelling is counted under, and a beginning's
        self.under = {t: self.node(t).rstrip("\0") for t in terms} | {x + "*": x + "*" for x in beginnings}
        self.spans = (min((len(t) - distance_limit(t) for t in terms), default=99), max((len(t) + distance_limit(t) for t in terms), default=0))
        # pieces of a term with a letter between them: an edit spoils one of them at most, a swap too, so one more piece than edits leaves one whole
        self.ends: set[tuple[str, int]] = set()
        for t in filter(distance_limit, terms):
            for size in range(len(t) - distance_limit(t), len(t) + distance_limit(t) + 1):
                self.ends |= {("<" + t[:2], size), (">" + t[-2:], size)}
        self.middles = _any_of({t[3:6] for t in terms if distance_limit(t) > 1})
        # a beginning's last piece has no fixed place
        self.least = min((len(x) - distance_limit(x) for x in beginnings), default=99)
        self.starts = {x[:2] for x in beginnings}
        self.later = _any_of({x[3:] for x in beginnings if distance_limit(x) == 1} | {y for x in beginnings if distance_limit(x) > 1 for y in (x[3:6], x[7:])})
        # by limit: lengths that a misspelling (a beginning of one) can have, and what deletions leave of the terms (beginnings)
        near = lambda of: [(k, {n for t in of if distance_limit(t) == k for n in range(len(t) - k, len(t) + k + 1)}, {d for t in of if distance_limit(t) == k for d in deletions(t, k)}) for k in {*map(distance_limit, of)} - {0}]
        self.near_terms, self.near_starts = near(terms), near(beginnings)

    def node(self, word: str) -> str:
        """The lexicon's node of a word, or ''."""
        if word + "\0" in self.nodes:
            return word + "\0"
        return next((word[:k] for k in self.sizes if word[:k] in self.nodes and len(word) >= k), "")

    def kind(self, token: str) -> str:
        """'' for none, '=' and the node it has, '@' and the node that its symbols spell, or '~' and the node of the term that it misspells, with * if its beginning does."""
        word = _EDGE.sub("", token)
        if node := self.node(word):
            return "=" + node
        if not word.isalpha():
            read = "".join(LOOKALIKES.get(c, c) for c in token.strip("\"'“”«»„‘’.,;:()[]{}"))
            read = _EDGE.sub("", read)
            if any(c.isalpha() for c in token) and read != word and read.isalpha() and (node := self.node(read)):
                return "@" + node
            word = re.sub(r"[^\w]|[\d_]", "", read)
        if word not in self.known_clean and self.possible(word):
            for _, term in self.trie.near(word):
                return "~" + self.under[term]
        return ""

    def possible(self, word: str) -> bool:
        """False only for words that misspell no term and begin with no misspelt beginning."""
        n = len(word)
        if self.spans[0] <= n <= self.spans[1] and (("<" + word[:2], n) in self.ends or (">" + word[-2:], n) in self.ends or self.middles.search(word)):
            if any(n in sizes and not left.isdisjoint(deletions(word, k)) for k, sizes, left in self.near_terms):
                return True
        if n >= self.least and (word[:2] in self.starts or self.later.search(word) is not None):
            return any(m <= n and not left.isdisjoint(deletions(word[:m], k)) for k, sizes, left in self.near_starts for m in sizes)
        return False

    def chance(self, kind: str, quoted: bool) -> float:
        p = self.odds.get(kind if kind[0] == "~" else kind[1:], 0.0) - 0.02 * (kind[0] == "@")
        return min(p, self.odds["quoted"]) if quoted else p


def tokens_of(text: str) -> list[str]:
    return text.lower().split()


def quoted_at(tokens: list[str], at: int, context: int = CONTEXT) -> bool:
    """Whether a quotation opens at or before the place and closes at or after it, within the context window."""
    opens = False
    for t in tokens[at : max(-1, at - context) : -1] if at - context >= 0 else tokens[at::-1]:
        if t[0] in OPENING:
            opens = True
            break
        if t[-1] in CLOSING and t is not tokens[at]:
            break
    if not opens:
        return False
    for j in range(at, min(len(tokens), at + context)):
        if any(c in CLOSING for c in tokens[j].rstrip(".,;:!?")[-1:]) or tokens[j][-1] in CLOSING:
            return True
        if j > at and tokens[j][0] in OPENING:
            return False
    return False


def _apart(samples: list[tuple[np.ndarray, int]], names: np.ndarray) -> list[int]:
    """Rows without near copies of earlier ones: none of whose three least shingle names stood in a row before."""
    seen: set[int] = set()
    kept = []
    for i, (tokens, _) in enumerate(samples):
        least = np.unique(windows(names[tokens], 4))[:3].tolist()
        if not least:
            least = [hash(tuple(tokens.tolist()))]
        if seen.isdisjoint(least):
            kept.append(i)
        seen.update(least)
    return kept


def _nodes(words: list[str], owner: np.ndarray, word: np.ndarray, labels: np.ndarray) -> set[str]:
    """Trie nodes that tell toxic rows: closed ones (no longer node covers the same rows) of sufficient likelihood ratio."""
    rows = len(labels)
    toxic, clean = int(labels.sum()), int(rows - labels.sum())

    def part(x, n, share):
        return np.where(x > 0, x * np.log(np.maximum(x, 1e-9) / np.maximum(n * share, 1e-9)), 0.0)

    tried: list[tuple[list[str], np.ndarray, np.ndarray]] = []
    for size in [*NODE_SIZES, 0]:
        ids: dict[str, int] = {}
        of = np.fromiter((ids.setdefault((w[:size] if len(w) >= size else "") if size else w + "\0", len(ids)) for w in words), np.int64, len(words))
        pair = of[word]  # the driver's largest arrays: sorted and cut in place
        pair *= rows
        pair += owner
        pair.sort()
        pair = pair[np.concatenate(([True], pair[1:] != pair[:-1]))] if len(pair) else pair
        is_toxic = labels[pair % rows] == 1
        pair //= rows
        t = np.bincount(pair[is_toxic], minlength=len(ids)).astype(float)
        c = np.bincount(pair, minlength=len(ids)) - t
        share = (t + c) / max(rows, 1)
        ratio = np.where(t * clean > 20 * c * toxic, 2 * (part(t, toxic, share) + part(c, clean, share)), 0.0)
        use = np.flatnonzero(t + c >= LEAST_ROWS)
        back = list(ids)
        tried.append(([back[k] for k in use], t[use], ratio[use]))
        del ids, back, of, pair, is_toxic, t, c, share, ratio
        release()
    # a likelihood ratio as large as its least over all that were tried would be an accident
    least = 2 * np.log(max(1, sum(len(x) for x, _, _ in tried)) / ACCIDENT)
    support = {x: int(n) for names, t, ratio in tried for x, n, g in zip(names, t, ratio) if x and g >= least}
    longer: dict[str, int] = {}
    for node, n in support.items():
        for k in range(NODE_SIZES[0], len(node.rstrip("\0")) + node.endswith("\0")):
            longer[node[:k]] = max(longer.get(node[:k], 0), n)
    closed = {x for x, n in support.items() if longer.get(x, 0) < 0.9 * n}
    return {x for x in closed if not any(x[:k] in closed for k in range(NODE_SIZES[0], len(x)))}


def learn(samples: list[tuple[np.ndarray, int]], tokens: list[str]) -> Lexicon:
    """Lexicon of rows, each of them numbers of tokens in text order and whether it is toxic."""
    if not samples:
        return Lexicon(set(), [], {"quoted": 0.0}, set(), 0.0)
    numbers: dict[str, int] = {}
    word_of = np.fromiter((numbers.setdefault(_EDGE.sub("", t), len(numbers)) for t in tokens), np.int32, len(tokens))
    names = list(numbers)
    salt = mix(np.arange(len(tokens), dtype=np.uint64) + np.uint64(1))
    kept = _apart(samples, salt)
    own = [np.unique(word_of[samples[i][0]]) for i in kept]
    labels = np.array([samples[i][1] for i in kept], np.int64)
    owner, word = np.repeat(np.arange(len(kept), dtype=np.int32), [len(x) for x in own]), np.concatenate(own) if own else np.zeros(0, np.int32)
    del own, numbers, word_of, salt
    picked = _nodes(names, owner, word, labels)
    del owner, word
    # for the automata: all words that a node covers
    covering = Lexicon(picked, [], {}, set(), 0.0)
    terms = sorted(w for w in names if distance_limit(w) and covering.node(w))
    lexicon = Lexicon(picked, terms, {"quoted": 0.5}, set(), 0.0)
    kinds = [lexicon.kind(t) for t in tokens]
    special = np.array([bool(k) for k in kinds], bool) if kinds else np.zeros(0, bool)
    rows_with = Counter(int(t) for i in kept if not samples[i][1] for t in np.unique(samples[i][0]) if special[t])
    toxic_rows: Counter = Counter()
    clean_rows: Counter = Counter()
    quoted, none = [1, 1], [0, 0]
    for i in kept:
        ids, y = samples[i]
        found = np.flatnonzero(special[ids]) if len(ids) else np.zeros(0, np.int64)
        sure = [int(j) for j in found if kinds[ids[j]][0] != "~"]
        text = [tokens[t] for t in ids] if sure else []
        if sure and all(quoted_at(text, j) for j in sure):
            quoted[1 - y] += 1
        elif sure:
            (toxic_rows if y else clean_rows).update({kinds[ids[j]][1:] for j in sure})
        elif not len(found):
            none[1 - y] += 1
        elif y:
            toxic_rows.update({kinds[ids[j]] for j in found})
        else:  # clean rows whose misspelling is new: as often will other rows bring new ones
            clean_rows.update({kinds[ids[j]] for j in found if rows_with[int(ids[j])] == 1})
    odds = {x: (toxic_rows[x] + 1) / (toxic_rows[x] + clean_rows[x] + 1.2) for x in [*picked, *("~" + x.rstrip("\0") for x in picked), *("~" + x + "*" for x in picked if not x.endswith("\0"))]}
    clean_words = {_EDGE.sub("", tokens[t]) for t in rows_with if kinds[t][0] == "~"}
    return Lexicon(picked, terms, odds | {"quoted": quoted[0] / sum(quoted)}, clean_words, none[0] / max(1, sum(none)))


def training_rows(docs: DataFrame, labels: DataFrame, rows: int = TRAIN_ROWS) -> tuple[list[tuple[np.ndarray, int]], list[str]]:
    """A bounded sample of the rows whose labels may be learned: their tokens, numbered, in order of ids."""
    usable = labels.select(F.col("doc_id").cast("long").alias("_id"), F.col("toxic").cast("int").alias("_toxic")).where("_id is not null and _toxic is not null and crc32(cast(_id as string)) % 3 <> 1")
    least = usable.groupBy("_id").agg(F.max("_toxic").alias("_toxic")).orderBy(F.xxhash64("_id"), "_id").limit(rows)
    texts = docs.select(F.col("doc_id").cast("long").alias("_id"), F.col("text").cast("string").alias("text"))
    numbers: dict[str, int] = {}
    found = []
    for r in texts.join(F.broadcast(least), "_id").toLocalIterator(prefetchPartitions=True):
        ids = np.array([numbers.setdefault(t, len(numbers)) for t in tokens_of(r.text or "")], np.int32)
        found.append((r._id, len(ids), ids, int(r._toxic > 0)))
    found.sort(key=lambda x: x[:2])
    return [(ids, y) for _, _, ids, y in found], list(numbers)


class Scorer:
    def __init__(self, lexicon: Lexicon):
        self.lexicon, self.clean, self.hot = lexicon, set(), {}

    def score(self, text: str) -> tuple[float, list[str]]:
        tokens = tokens_of(text)
        own = set(tokens)
        for t in own.difference(self.clean):
            if t not in self.hot:
                if kind := self.lexicon.kind(t):
                    self.hot[t] = kind
                else:
                    if len(self.clean) >= KEPT_WORDS:
                        self.clean.clear()
                    self.clean.add(t)
        found = own.intersection(self.hot) if self.hot else ()
        if not found:
            return self.lexicon.base, []
        clean = 1.0
        for i, t in enumerate(tokens):
            if t in found:
                clean *= 1 - self.lexicon.chance(self.hot[t], quoted_at(tokens, i))
                if clean < 1e-9:
                    break
        # quotations add up no further than one of them goes
        kinds = [self.hot[t] for t in found]
        if all(quoted_at(tokens, i) for i, t in enumerate(tokens) if t in found):
            clean = max(clean, 1 - self.lexicon.odds["quoted"])
        return max(self.lexicon.base, 1 - clean), sorted(set(kinds))


def scored(docs: DataFrame, lexicon: Lexicon, keep: str = "") -> DataFrame:
    """doc_id, score and hits of every row; with keep all columns and the score under that name."""
    shared = docs.sparkSession.sparkContext.broadcast(lexicon)

    def run(batches):
        scorer = Scorer(shared.value)
        for rows, _, _ in text_slabs(batches):
            texts = rows.column(rows.schema.get_field_index("text")).cast(pa.string()).fill_null("").to_pylist()
            found = [scorer.score(t) for t in texts]
            if keep:
                yield pa.record_batch([*rows.columns, pa.array([s for s, _ in found])], names=[*rows.schema.names, keep])
            else:
                yield pa.record_batch([rows.column("doc_id"), pa.array([s for s, _ in found]), pa.array([",".join(k) for _, k in found])], names=["doc_id", "score", "hits"])

    if keep:
        return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(keep, DoubleType())]))
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double, hits string")


def fitted(spark: SparkSession, sf_dir: str) -> Lexicon:
    docs, labels = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("documents", "labels"))
    lexicon = learn(*training_rows(docs, labels))
    release()  # the sample is gone, but the driver lives on
    return lexicon


def without_toxic(docs: DataFrame, lexicon: Lexicon, limit: float = TOXIC) -> DataFrame:
    """docs without the rows that score the limit or more."""
    name = unused(docs, "score")
    return scored(docs, lexicon, name).where(F.col(name) < limit).drop(name)


def op4_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    rows = scored(docs, fitted(spark, sf_dir))
    return rows.select("doc_id", (F.expr("crc32(cast(doc_id as string)) % 3") == 1).alias("held_out"), "score", (F.col("score") >= TOXIC).cast("int").alias("predicted"))
