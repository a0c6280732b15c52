"""Masked pseudo-likelihood scores by a bidirectional window network.

Every word is predicted from the two words on either side of it, with itself masked. The
words of the whole corpus are counted in a table, by their 64-bit names. They fall into
cells of about equal mass, and cells into classes. The chance of a word is its class's,
times its cell's within the class, both softmaxes of the network, times its own count's
share of the cell; a word as frequent as a cell has one for itself. The network (an
embedding for each of the four places, one hidden layer, a softmax over classes and one
over the cells of each class, which start from the counts) is trained in NumPy with Adagrad.

Classes, and cells of a class, follow the fourth root and embeddings the square root of the
counted vocabulary. The most frequent words, as many as a broadcast may hold, are known to
every task with their cell, embedding and share. Rarer ones have a cell and an embedding by
hash (so have the less frequent of the broadcast ones an embedding), but their counts are
their own: scoring joins them from the table.

Counts and training cover the whole corpus and are distributed: documents are dealt by hash
into shards, as many as the counts say, each is trained on in order of ids from the common
weights, and what shards have learned is averaged by words, in as many rounds as there are
parts of the corpus, each document in one of them. Scores do not depend on how the input is
partitioned, but for the order in which averages are added up. Sums are reduced in chunks.

Defined results: a document without words scores 0 in sum and null in mean; a null text
has no words; places beyond a document's ends are a word of their own; a word that was not
counted has a count of 0; an empty table gives no rows; repeated rows are scored each; rows
without id are scored too; texts are read whole; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import written
from .kernel import LOWER, SPACED_WORD, text_slabs, words

#: Least embeddings and classes (and cells of a class), width of embeddings, words on either side.
LEAST_IDS, LEAST_CLASSES, WIDTH, SIDE = 1 << 14, 64, 16, 2
#: Offsets of the places around a word.
PLACES = [*range(-SIDE, 0), *range(1, SIDE + 1)]
#: Most frequent words that every task knows; the others' counts are joined.
HEAD = 1 << 20
#: Buckets of the lookup of those words, in bits of the name.
BUCKET_BITS = 20
#: Entries of a task's counts that are summed before they are sent.
COUNTED = 1 << 21
#: Words of a training step (more for more classes), step size, rounds over parts of the corpus.
STEP, RATE, ROUNDS = 8192, 0.15, 2
#: Shards of a round for corpora of as many times so many words, and shards whose chunks are added up in one group first.
SHARDS, SHARD_WORDS, GROUP = 16, 1 << 16, 64
#: Rows of a run that is added up by itself, more than.
LONG_RUN = 24
#: Numbers of a chunk of a reduction.
CHUNK = 1 << 14


class Vocabulary:
    """Cells, embedding rows and log-shares: of the most frequent words their own, of the others by hash."""

    def __init__(self, names: np.ndarray, n: np.ndarray, distinct: int, total: int):
        self.total = total
        self.ids = max(LEAST_IDS, 1 << int(np.ceil(np.log2(16 * np.sqrt(max(distinct, 1))))))
        self.classes = max(LEAST_CLASSES, 8 * int(np.ceil(distinct**0.25 / 4)))
        self.cells = self.classes**2
        order = np.lexsort((names, -n))
        smooth = n[order] + 1
        mass = total + distinct + 1
        below = np.cumsum(smooth) - smooth / 2
        of, row = np.empty(len(n), np.int32), np.empty(len(n), np.int32)
        of[order] = np.minimum(below / mass * self.cells, self.cells - 1)
        self.own = self.ids // 2
        row[order] = np.arange(len(n))
        by_name = np.argsort(names)
        self.names, self.of, self.row = (x[by_name] for x in (names, of, row))
        self.smooth = smooth[np.argsort(order)][by_name]
        self.start = np.searchsorted(self.names >> np.uint64(64 - BUCKET_BITS), np.arange((1 << BUCKET_BITS) + 1, dtype=np.uint64)).astype(np.int32)
        #: The first cell of words that are not among these.
        self.first = min(int(smooth.sum() / mass * self.cells), self.cells - 1)
        self.weigh(np.zeros(self.cells))

    def weigh(self, others: np.ndarray) -> None:
        """Log-masses of the cells, given what the other words bring to each, and log-shares."""
        mass = np.bincount(self.of, weights=self.smooth, minlength=self.cells) + others
        mass[self.first :] += 1  # a word that was not counted
        self.log_mass = np.log(np.maximum(mass, 1))
        self.mass = mass.astype(np.float32)
        self.share = (np.log(self.smooth) - self.log_mass[self.of]).astype(np.float32)

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "smooth"}  # tasks need the shares only

    def find(self, names: np.ndarray) -> np.ndarray:
        """Places of names among the most frequent words; -1 for others."""
        bucket = (names >> np.uint64(64 - BUCKET_BITS)).astype(np.int64)
        at, end = self.start[bucket], self.start[bucket + 1]
        out = np.full(len(names), -1, np.int32)
        todo = np.flatnonzero(at < end)
        while len(todo):
            hit = self.names[at[todo]] == names[todo]
            out[todo[hit]] = at[todo[hit]]
            todo = todo[~hit]
            at[todo] += 1
            todo = todo[at[todo] < end[todo]]
        return out

    def look(self, names: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places among the most frequent words, embedding rows and cells."""
        found = self.find(names)
        low = (names & np.uint64(0xFFFFFFFF)).astype(np.int64)
        ids = (self.own + (low * (self.ids - self.own) >> 32)).astype(np.int32)
        of = (self.first + (low * (self.cells - self.first) >> 32)).astype(np.int32)
        known = np.flatnonzero(found >= 0)
        row = self.row[found[known]]
        ids[known[row < self.own]] = row[row < self.own]
        of[known] = self.of[found[known]]
        return found, ids, of


def contexts(data: np.ndarray, offsets: np.ndarray, vocabulary: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Names, places among the most frequent words, cells, embedding rows, contexts (one row of embedding rows for each place) and the documents' offsets."""
    _, _, names, of_doc = words(LOWER[data], offsets, SPACED_WORD)
    found, ids, of = vocabulary.look(names)
    n = len(ids)
    doc = np.repeat(np.arange(len(of_doc) - 1), np.diff(of_doc))
    around = np.full((2 * SIDE, n), vocabulary.ids, np.int32)
    for j in range(1, SIDE + 1):
        same = doc[j:] == doc[:-j] if n > j else np.zeros(0, bool)
        around[SIDE - j, j:][same] = ids[:-j][same]
        around[SIDE + j - 1, :-j][same] = ids[j:][same]
    return names, found, of, ids, around, of_doc


def _exp(x: np.ndarray, most: float) -> tuple[np.ndarray, np.ndarray]:
    """Exponentials of a row's logits (in place, as large as single precision holds; none is over most) and their sums."""
    if most > 60:
        np.minimum(x, 60, out=x)
    np.exp(x, out=x)
    return x, np.maximum(x @ np.ones(x.shape[1], np.float32), 1e-30)


class Network:
    """The weights, as one flat vector for reductions."""

    def __init__(self, of: Vocabulary, flat: np.ndarray | None = None):
        c = self.classes = of.classes
        # the last embedding is that of places beyond a document
        self.shapes = [(2 * SIDE, of.ids + 1, WIDTH), (WIDTH,), (WIDTH, c), (c,), (c, WIDTH, c), (c, c)]
        if flat is None:
            r = np.random.default_rng(7)
            parts = [(r.standard_normal(s) * (0.1 if len(s) == 3 and s[0] != c else 0)).astype(np.float32) for s in self.shapes]
            parts[2] = (r.standard_normal(self.shapes[2]) * 0.1).astype(np.float32)
            # both softmaxes start from the counts
            mass = np.maximum(of.mass.reshape(c, c), 0.5)
            parts[3], parts[5] = np.log(mass.sum(axis=1) / mass.sum()), np.log(mass / mass.sum(axis=1, keepdims=True))
            flat = np.concatenate([x.astype(np.float32).ravel() for x in parts])
        self.flat = flat
        at, self.parts = 0, []
        for s in self.shapes:
            size = int(np.prod(s))
            self.parts.append(flat[at : at + size].reshape(s))
            at += size

    def hidden(self, around: np.ndarray) -> np.ndarray:
        """The hidden layer and a column of ones, for biases."""
        embed, bias = self.parts[:2]
        hidden = embed[0].take(around[0], axis=0)
        for j in range(1, 2 * SIDE):
            hidden += embed[j].take(around[j], axis=0)
        hidden += bias
        out = np.ones((len(hidden), WIDTH + 1), np.float32)
        np.tanh(hidden, out=out[:, :WIDTH])
        return out

    def logits(self) -> tuple[np.ndarray, float, np.ndarray, float]:
        """Weights with biases of both softmaxes, and what no logit is over: the hidden layer is within 1."""
        outer = np.concatenate((self.parts[2], self.parts[3][None]))
        inner = np.concatenate((self.parts[4], self.parts[5][:, None]), axis=1)
        return outer, float(np.abs(self.parts[2]).sum(axis=0).max() + self.parts[3].max()), inner, float(np.abs(self.parts[4]).sum(axis=1).max() + self.parts[5].max())

    def groups(self, of: np.ndarray) -> tuple[np.ndarray, list[tuple[int, int, int]], np.ndarray, np.ndarray]:
        """An order of the words by class, (class, from, to) of each that occurs, and where a word's class and cell stand in its row of logits, in rows laid end to end."""
        group = (of // self.classes).astype(np.int16 if self.classes < 1 << 15 else np.int32)
        order = np.argsort(group, kind="stable")
        group = group[order]
        ends = np.searchsorted(group, np.arange(self.classes + 1))
        rows = np.arange(len(of)) * self.classes
        return order, [(c, a, b) for c, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist())) if a < b], rows + group, rows + (of[order] - group.astype(np.int32) * self.classes)

    def within(self, hidden: np.ndarray, inner: np.ndarray, groups: list[tuple[int, int, int]]) -> np.ndarray:
        """Logits of the cells of each word's own class."""
        out = np.empty((len(hidden), self.classes), np.float32)
        for c, a, b in groups:
            np.matmul(hidden[a:b], inner[c], out=out[a:b])
        return out

    def log_chances(self, around: np.ndarray, of: np.ndarray) -> np.ndarray:
        """Log-chances of the words' cells."""
        order, groups, at_class, at_cell = self.groups(of)
        hidden = self.hidden(around.take(order, axis=1))
        outer, outer_most, inner, inner_most = self.logits()
        chance = np.empty((2, len(of)), np.float32)
        for k, logits, most, at in ((0, hidden @ outer, outer_most, at_class), (1, self.within(hidden, inner, groups), inner_most, at_cell)):
            x, total = _exp(logits, most)
            np.divide(x.ravel()[at], total, out=chance[k])
        out = np.empty(len(of))
        out[order] = np.log(np.maximum(chance, 1e-30)).sum(axis=0, dtype=np.float64)
        return out


def _run_sums(keys: np.ndarray, order: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The distinct ones of sorted keys, the frequent first, and the sums of their rows of x, whose numbers are in order."""
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1])))
    size = np.diff(first, append=len(keys))
    most = int(size.max())
    by_size = np.argsort(-size, kind="stable")
    first, size = first[by_size], size[by_size]
    out = x.take(order[first], axis=0)
    # long runs are added up one by one, and of all others the second rows, the third ones and so on
    long = int(np.searchsorted(-size, -LONG_RUN))
    for k in range(1, min(most, LONG_RUN)):
        to = int(np.searchsorted(-size, -k))
        out[long:to] += x.take(order[first[long:to] + k], axis=0)
    ones = np.ones(most, np.float32)
    for k, (a, n) in enumerate(zip(first[:long].tolist(), size[:long].tolist())):
        np.matmul(ones[:n], x.take(order[a : a + n], axis=0), out=out[k])
    return keys[first], out


class Trainer:
    def __init__(self, of: Vocabulary, flat: np.ndarray):
        self.net = Network(of, flat.copy())
        self.sums = [np.full(s if k else s[:2], 1e-2, np.float32) for k, s in enumerate(self.net.shapes)]
        # small corpora take smaller steps, and so enough of them
        self.step_words, self.words = min(max(STEP, 64 * of.classes), max(256, of.total // 512)), 0

    def slab(self, of: np.ndarray, ids: np.ndarray, around: np.ndarray, rng: np.random.Generator) -> None:
        """One pass over a slab's words, in steps of neighbouring ones."""
        for k in rng.permutation(-(-len(of) // self.step_words)):
            self.step(of, ids, around, k * self.step_words, min(len(of), (k + 1) * self.step_words))

    def step(self, of: np.ndarray, ids: np.ndarray, around: np.ndarray, at: int, to: int) -> None:
        embed, bias, out, out_bias, inner, inner_bias = self.net.parts
        around, n = around[:, at:to], to - at
        order, groups, at_class, at_cell = self.net.groups(of[at:to])
        hidden = self.net.hidden(around.take(order, axis=1))
        outer, outer_most, both, inner_most = self.net.logits()
        # a row of logits becomes its exponentials, less their sum at the word's own place: the gradient but for a factor, which the narrow arrays take
        grad, total = _exp(hidden @ outer, outer_most)
        grad.ravel()[at_class] -= total
        by_class = 1 / (total * n)
        x, total = _exp(self.net.within(hidden, both, groups), inner_most)
        x.ravel()[at_cell] -= total
        by_cell = 1 / (total * n)
        inner_grad, inner_bias_grad = np.zeros_like(inner), np.zeros_like(inner_bias)
        back = np.empty((n, WIDTH), np.float32)
        scaled = hidden * by_cell[:, None]
        for c, a, b in groups:
            np.matmul(x[a:b], inner[c].T, out=back[a:b])
            g = scaled[a:b].T @ x[a:b]
            inner_grad[c], inner_bias_grad[c] = g[:-1], g[-1]
        back *= by_cell[:, None]
        back += (grad @ out.T) * by_class[:, None]
        back *= 1 - hidden[:, :WIDTH] ** 2
        g = (hidden * by_class[:, None]).T @ grad
        parts = ((out, g[:-1]), (out_bias, g[-1]), (inner, inner_grad), (inner_bias, inner_bias_grad), (bias, back.sum(axis=0)))
        for (part, g), total in zip(parts, (self.sums[2], self.sums[3], self.sums[4], self.sums[5], self.sums[1])):
            total += g * g
            part -= RATE * g / np.sqrt(total)
        placed = np.empty_like(back)
        placed[order] = back
        # neighbours of neighbouring words are one stretch of words: sort its rows once, add runs of equal ones
        low, high = max(0, at - SIDE), min(len(ids), to + SIDE)
        own = ids[low:high]
        beyond = embed.shape[1] - 1
        order = np.argsort(own.astype(np.uint16) if beyond < 1 << 16 else own, kind="stable")
        spread = np.zeros((high - low, 2 * SIDE, WIDTH), np.float32)
        for j, by in enumerate(PLACES):
            a, b = max(at, low - by), min(to, high - by)
            spread[a + by - low : b + by - low, j] = placed[a - at : b - at]
            rim = np.flatnonzero(around[j] == beyond)
            if len(rim):
                spread[(rim + at + by - low)[(rim + at >= a) & (rim + at < b)], j] = 0
                self._add(j, np.array([beyond]), placed[rim].sum(axis=0, keepdims=True))
        rows, g = _run_sums(own.take(order), order, spread.reshape(high - low, -1))
        for j in range(2 * SIDE):
            self._add(j, rows, g[:, j * WIDTH : (j + 1) * WIDTH])
        self.words += n

    def _add(self, j: int, rows: np.ndarray, g: np.ndarray) -> None:
        sums, embed = self.sums[0][j], self.net.parts[0][j]
        total = sums.take(rows) + np.einsum("ij,ij->i", g, g) / WIDTH
        sums[rows] = total
        g *= (RATE / np.sqrt(total))[:, None]
        embed[rows] = embed.take(rows, axis=0) - g


def _reduced(parts: DataFrame) -> dict[int, np.ndarray]:
    """Sums of the vectors that shards sent in chunks, added up by chunk and salt, then by chunk."""

    def adder(kind):
        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total, chunk = None, 0
            for b in batches:
                chunk = b.column("chunk")[0].as_py()
                for v in b.column("part"):
                    x = np.frombuffer(v.as_buffer(), kind)
                    total = x.astype(np.float64) if total is None else total + x
            yield pa.record_batch([pa.array([chunk], pa.int32()), pa.array([0], pa.int32()), pa.array([total.tobytes()], pa.binary())], names=["chunk", "salt", "part"])

        return add

    salted = parts.groupBy("chunk", "salt").applyInArrow(adder(np.float32), _PARTS)
    return {r.chunk: np.frombuffer(r.part, np.float64) for r in salted.groupBy("chunk").applyInArrow(adder(np.float64), _PARTS).collect()}


_PARTS = "chunk int, salt int, part binary"


def _chunks(vector: np.ndarray, salt: int) -> pa.RecordBatch:
    """A float32 vector in chunks."""
    at = range(0, len(vector), CHUNK)
    return pa.record_batch([pa.array(at, pa.int32()), pa.array([salt] * len(at), pa.int32()), pa.array([vector[a : a + CHUNK].tobytes() for a in at], pa.binary())], names=["chunk", "salt", "part"])


def counts(docs: DataFrame) -> DataFrame:
    """name and n: how often each word stands in all documents."""

    def summed(held):
        names, n = (np.concatenate(x) for x in zip(*held))
        order = np.argsort(names)
        names, n = names[order], n[order]
        first = np.flatnonzero(np.concatenate(([True], names[1:] != names[:-1])))
        return pa.record_batch([pa.array(names[first].view(np.int64)), pa.array(np.add.reduceat(n, first))], names=["name", "n"])

    def run(batches):
        held, size = [], 0
        for _, data, offsets in text_slabs(batches):
            names = words(LOWER[data], offsets, SPACED_WORD)[2]
            if len(names):
                held.append(np.unique(names, return_counts=True))
                size += len(held[-1][0])
            if size > COUNTED:
                yield summed(held)
                held, size = [], 0
        if held:
            yield summed(held)

    return written(docs.select("text").mapInArrow(run, "name long, n long").groupBy("name").agg(F.sum("n").alias("n")), "vocabulary", compact=True)


def classes(count: DataFrame) -> tuple[Vocabulary, DataFrame | None]:
    """The vocabulary, and name and log-count (plus one smoothing) of the words that it does not hold, if any."""
    size = F.floor(F.log2("n") * 16).cast("int")
    sizes = {r.size: (r.words, r.total) for r in count.groupBy(size.alias("size")).agg(F.count("*").alias("words"), F.sum("n").alias("total")).collect()}
    distinct, total = sum(w for w, _ in sizes.values()), sum(t for _, t in sizes.values())
    held, least = 0, max(sizes, default=0) + 1
    for s in sorted(sizes, reverse=True):
        if held + sizes[s][0] > HEAD:
            break
        held, least = held + sizes[s][0], s
    head = count.where(size >= least).select("name", "n").toArrow()
    of = Vocabulary(head.column("name").to_numpy().view(np.uint64), head.column("n").to_numpy(), distinct, total)
    if held == distinct:
        return of, None
    rest = count.where(size < least)
    cell_of = F.lit(of.first) + F.shiftright(F.col("name").bitwiseAND(F.lit(0xFFFFFFFF)) * (of.cells - of.first), 32)
    others = np.zeros(of.cells)
    for r in rest.groupBy(cell_of.cast("int").alias("c")).agg(F.sum(F.col("n") + 1).alias("mass")).collect():
        others[r.c] = r.mass
    of.weigh(others)
    return of, rest.select("name", F.log(F.col("n") + F.lit(1.0)).alias("log_n"))


def train(docs: DataFrame, of: Vocabulary, rounds: int = ROUNDS) -> np.ndarray:
    """Weights after one pass over all documents, in rounds of averaging."""
    sc = docs.sparkSession.sparkContext
    flat = Network(of).flat
    # a shard has twice as many words as it sends weights, but for corpora that would leave cores idle
    shards = max(1, min(SHARDS, of.total // (rounds * SHARD_WORDS)), of.total // (rounds * 2 * len(flat)))
    salts = -(-shards // GROUP)
    dealt = docs.withColumn("_h", F.xxhash64("doc_id", "text")).withColumn("shard", F.expr(f"cast(pmod(shiftrightunsigned(_h, 8), {shards}) as int)"))
    for turn in range(rounds):
        shared = sc.broadcast((flat, of))

        def run(batches):
            start, vocabulary = shared.value

            def learned(trainer):
                weight = np.float32(trainer.words)
                return _chunks(np.concatenate(((trainer.net.flat - start) * weight, [weight])).astype(np.float32), now % salts)

            trainer, now, rng = None, -1, None
            for batch in batches:
                shard = batch.column("shard").to_numpy()
                cuts = [0, *(np.flatnonzero(np.diff(shard)) + 1).tolist(), len(shard)]
                for a, b in zip(cuts, cuts[1:]):
                    if a < b and shard[a] != now:
                        if trainer is not None:
                            yield learned(trainer)
                        now = int(shard[a])
                        trainer, rng = Trainer(vocabulary, start), np.random.default_rng((turn, now))
                    for _, data, offsets in text_slabs([batch.slice(a, b - a)]):
                        _, _, target, ids, around, _ = contexts(data, offsets, vocabulary)
                        trainer.slab(target, ids, around, rng)
            if trainer is not None:
                yield learned(trainer)

        part = dealt.where(F.pmod("_h", F.lit(rounds)) == turn).repartitionById(int(shards), F.col("shard")).sortWithinPartitions("shard", "doc_id", "_h").select("shard", "text")
        got = _reduced(part.mapInArrow(run, _PARTS))
        total = np.concatenate([got[c] for c in sorted(got)]) if got else np.zeros(len(flat) + 1)
        if total[-1] > 0:
            flat = (flat + total[:-1] / total[-1]).astype(np.float32)
        shared.unpersist()
    return flat


def scored(docs: DataFrame, flat: np.ndarray, of: Vocabulary, share: DataFrame | None) -> DataFrame:
    """Summed log-probabilities of each document's words, each from both sides."""
    shared = docs.sparkSession.sparkContext.broadcast((flat, of))

    def run(batches):
        weights, vocabulary = shared.value
        net = Network(vocabulary, weights)
        step = max(STEP, 64 * vocabulary.classes)
        for rows, data, offsets in text_slabs(batches, slab_bytes=1 << 20):
            names, found, target, _, around, of_doc = contexts(data, offsets, vocabulary)
            rare = found < 0
            # a rare word's log-count is joined
            score = np.concatenate(([0.0], -vocabulary.log_mass[target]))
            score[1:][~rare] = vocabulary.share[found[~rare]]
            for a in range(0, len(target), step):
                score[a + 1 : a + 1 + len(target[a : a + step])] += net.log_chances(around[:, a : a + step], target[a : a + step])
            total = np.cumsum(score)
            lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(rare)))[of_doc].astype(np.int32)), pa.array(names[rare].view(np.int64)))
            yield pa.record_batch([rows.column("doc_id"), pa.array(np.diff(of_doc), pa.int64()), pa.array(total[of_doc[1:]] - total[of_doc[:-1]]), lists], names=["doc_id", "n_words", "log_likelihood", "rare"])

    out = docs.select("doc_id", "text").mapInArrow(run, "doc_id long, n_words long, log_likelihood double, rare array<long>")
    if share is not None:
        each = out.withColumn("_row", F.monotonically_increasing_id()).withColumn("name", F.explode_outer("rare")).drop("rare")
        # rows without a rare word spread over names of their own
        each = each.withColumn("_rare", F.col("name").isNotNull()).withColumn("name", F.coalesce("name", F.xxhash64("_row")))
        log_n = F.sum(F.when(F.col("_rare"), F.col("log_n")))
        out = each.join(share, "name", "left").groupBy("_row").agg(F.first("doc_id").alias("doc_id"), F.first("n_words").alias("n_words"), (F.first("log_likelihood") + F.coalesce(log_n, F.lit(0.0))).alias("log_likelihood"))
    return out.select("doc_id", "n_words", "log_likelihood", F.when(F.col("n_words") > 0, F.col("log_likelihood") / F.col("n_words")).alias("mean_log"))


def pseudo_likelihood(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, log_likelihood and its mean of every row, by a network trained on docs."""
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    of, share = classes(counts(plain))
    return scored(plain, train(plain, of), of, share)


def op3_lmscore(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pseudo_likelihood(spark.read.parquet(f"{sf_dir}/documents.parquet"))
