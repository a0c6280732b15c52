"""Near-duplicate groups by bottom-k sketches.

A document's set is its distinct word shingles, named by one hash function. Documents
with equal sets form a class. Each class keeps the k least names of its set. The retained
values that stand in more than one sketch head inverted lists. A sketch is entered under
its rarest values only, as many as leave too few others for a link: two sketches with
enough values in common meet under one of these, and a value that very many documents
have (of a passage that they share) is the last to be a key. Classes that meet are
compared by the sketch of their union, and what that estimate leaves is verified on the
full sets.

Lists can be long and their members all alike, so pairs are never all written out. In
each of some rounds a list compares its members with one pivot, first the member whose
values are the most frequent, which stands nearest to all others; members take the label
of a pivot they are linked to, and lists under one label drop out. Labels only save work:
two rows have one label only if verified links join them. Of what still meets under two
labels, the names that no other set has are counted: they are in no intersection, which
bounds every similarity of a set from its size and its partner's. Lists fall into bands of
like sizes, and members that no size in their band allows a link drop out. The rest is
compared in full, within bands cut into blocks: matrix products of sketches say who has a
possible partner, and matrix products of full sets of those say which links hold, of which
a block returns a spanning forest. A pair is compared in the list of one of its common
keys. Groups are the connected components of the verified links, by min-label rounds with
pointer jumping, all on tables.

The least similarity of a link is an argument; the least number of sketch names in common
follows from it, and with it the number of keys. A link of just that similarity is missed
if its sketches have too few names in common: a chance of at most 3e-7 for sets over 24
names; smaller sets are compared whole.

Defined results: a null text, or one without words, has an empty set and stays alone;
texts under five words are one shingle; a row without id has no group and stays; rows that
repeat an id are one document, with the links of each of its texts; an empty table gives
no rows; other columns are ignored, whatever their names.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import discard, written
from .kernel import LOWER, SPACED_WORD, mix, release, text_slabs, unused, windows, words

#: Words of a shingle; links have 100 * intersection >= percent * union, by default this percent.
SHINGLE, PERCENT = 5, 85
#: Names of a sketch, and the chance that names in common miss a link.
SKETCH, MISS = 24, 3e-7
#: Members of a list in a block.
BLOCK = 512
#: Rounds of pivots, at most; another is worth its while if the last one found a link in one of so many lists.
ROUNDS, WORTH = 6, 4
#: Values of a slice of a matrix product.
COLUMNS = 2048
#: Bytes of a stored name: 48 bits leave no two names of two sets equal by chance.
NAME_BYTES = 6


class Rule:
    """What links of a percent or more have in common in their sketches, but for the chance MISS.

    Each of the k least names of two sets' union is in both sets with the chance of their
    similarity, and is then among the k least of either.
    """

    def __init__(self, percent: int):
        if not 0 < percent <= 100:
            raise ValueError("percent must be above 0 and at most 100")
        self.percent, like = percent, percent / 100
        below, shared = 0.0, 0
        while shared < SKETCH:
            below += math.comb(SKETCH, shared) * like**shared * (1 - like) ** (SKETCH - shared)
            if below > MISS:
                break
            shared += 1
        #: Names of SKETCH that a possible pair has in common, at least.
        self.shared = max(1, shared)
        #: How many of a sketch's rarest names are keys. Sets all of whose partners are whole sketches too have their own bound.
        self.keys = f"if(100 * n < {percent * SKETCH}, n - ceil({percent} * n / 100) + 1, least(n, {SKETCH}) - {self.shared} + 1)"
        #: The band of sizes; sizes of a link are in one band or in neighbours.
        self.band = f"cast(floor(ln(n) / {-math.log(min(like, 0.99)) * (1 + 1e-9)!r}) as int)"


def shingle_sets(data: np.ndarray, offsets: np.ndarray, k: int = SHINGLE) -> list[np.ndarray]:
    """The ordered distinct shingle names of each document of a slab."""
    _, _, names, of_doc = words(LOWER[data], offsets, SPACED_WORD)
    all_of = windows(names, k).view(np.int64)
    out = []
    for a, b in zip(of_doc[:-1].tolist(), of_doc[1:].tolist()):
        if b - a >= k:
            out.append(np.unique(all_of[a : b - k + 1]))
        else:
            out.append(windows(names[a:b], b - a).view(np.int64) if b > a else np.zeros(0, np.int64))
    return out


def sketches(docs: DataFrame, k: int = SKETCH) -> DataFrame:
    """Size, 128-bit name and bottom-k sketch of each row's set."""

    def run(batches):
        for rows, data, offsets in text_slabs(batches):
            sets = shingle_sets(data, offsets)
            yield pa.record_batch(
                [rows.column("doc_id"), pa.array([len(s) for s in sets], pa.int64()), pa.array([int(s.sum()) for s in sets], pa.int64()), pa.array([int(mix(s.view(np.uint64)).view(np.int64).sum()) for s in sets], pa.int64()), pa.array([s[:k] for s in sets], pa.list_(pa.int64()))],
                names=["doc_id", "n", "s1", "s2", "sketch"],
            )

    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return plain.mapInArrow(run, "doc_id long, n long, s1 long, s2 long, sketch array<long>")


def full_sets(docs: DataFrame, wanted: DataFrame) -> DataFrame:
    """The whole sets, as packed names, of wanted ones (id, and doc_id, n, s1, s2 of a row that has it)."""

    def run(batches):
        last, given = None, set()
        for rows, data, offsets in text_slabs(batches):
            ids, packed = [], []
            for at, s in enumerate(shingle_sets(data, offsets)):
                doc, id_, n, s1, s2 = (rows.column(c)[at].as_py() for c in range(5))
                if doc != last:
                    last, given = doc, set()
                # an id may stand on several rows and with several texts
                if id_ in given or (len(s), int(s.sum()), int(mix(s.view(np.uint64)).view(np.int64).sum())) != (n, s1, s2):
                    continue
                given.add(id_)
                ids.append(id_)
                packed.append(np.unique(s.view(np.uint64) & np.uint64((1 << 8 * NAME_BYTES) - 1)).view(np.uint8).reshape(-1, 8)[:, :NAME_BYTES].tobytes())
            yield pa.record_batch([pa.array(ids, pa.int64()), pa.array(packed, pa.binary())], names=["id", "names"])

    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    # a sort-merge join leaves rows of one id side by side
    return plain.join(wanted.hint("merge"), "doc_id").select("doc_id", "id", "n", "s1", "s2", "text").mapInArrow(run, "id long, names binary")


def _unpacked(raw: bytes) -> np.ndarray:
    out = np.zeros((len(raw) // NAME_BYTES, 8), np.uint8)
    out[:, :NAME_BYTES] = np.frombuffer(raw, np.uint8).reshape(-1, NAME_BYTES)
    return out.view(np.uint64).ravel()


def verified(pairs: DataFrame, sets: DataFrame, percent: int = PERCENT) -> DataFrame:
    """Those pairs (a, b) whose full sets are similar enough."""

    def run(batches):
        release()
        for rows in batches:
            keep = []
            for x, y in zip(rows.column("x").to_pylist(), rows.column("y").to_pylist()):
                n, m = len(x) // NAME_BYTES, len(y) // NAME_BYTES
                both = len(np.intersect1d(_unpacked(x), _unpacked(y), assume_unique=True)) if 100 * min(n, m) >= percent * max(n, m) else 0
                keep.append(100 * both >= percent * (n + m - both))
            yield pa.record_batch([rows.column("a"), rows.column("b")], names=["a", "b"]).filter(pa.array(keep, pa.bool_()))

    joined = pairs.join(sets.select(F.col("id").alias("a"), F.col("names").alias("x")), "a").join(sets.select(F.col("id").alias("b"), F.col("names").alias("y")), "b")
    return joined.select("a", "b", "x", "y").mapInArrow(run, "a long, b long")


def _plausible(rule: Rule, n1: str, n2: str, s1: str, s2: str) -> str:
    """Sizes that allow a link, and an estimate from the sketch of the union."""
    union = f"slice(array_sort(array_union({s1}, {s2})), 1, {SKETCH})"
    return f"100 * least({n1}, {n2}) >= {rule.percent} * greatest({n1}, {n2}) and {SKETCH} * size(array_intersect(array_intersect({s1}, {s2}), {union})) >= {rule.shared} * size({union})"


def components(links: DataFrame) -> DataFrame:
    """(id, label): the least id that links reach, for every id that has a link."""
    both = written(links.select("a", "b").union(links.select("b", "a")).distinct(), "links")
    labels = written(both.groupBy(F.col("a").alias("id")).agg(F.least(F.min("b"), F.first("a")).alias("label")), "labels")
    while True:
        near = both.join(labels, both.b == labels.id).groupBy(F.col("a").alias("id")).agg(F.min("label").alias("near"))
        lower = labels.join(near, "id").select("id", F.col("label").alias("was"), F.least("label", "near").alias("low"))
        jump = labels.select(F.col("id").alias("low"), F.col("label").alias("jump"))
        new = written(lower.join(jump, "low", "left").withColumn("label", F.least("low", "jump")).select("id", "label", (F.col("label") < F.col("was")).alias("moved")), "labels")
        discard(labels)
        labels = new
        if new.where("moved").isEmpty():
            discard(both)
            return labels.select("id", "label")


def _lists(batches, *by: str):
    """Tables of rows with equal values in `by`, of batches that are sorted by it."""
    release()
    rest = None
    for b in batches:
        t = pa.Table.from_batches([b]) if rest is None else pa.concat_tables([rest, pa.Table.from_batches([b])])
        change = np.zeros(t.num_rows, bool)
        for name in by:
            v = t.column(name).to_numpy()
            change[1:] |= v[1:] != v[:-1]
        cuts = [0, *np.flatnonzero(change).tolist()]
        for x, y in zip(cuts, cuts[1:]):
            yield t.slice(x, y - x)
        rest = t.slice(cuts[-1])
    if rest is not None and rest.num_rows:
        yield rest


def _common(values: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """How many values each two rows have in common, by matrix products over slices of the values that stand in more than one row."""
    n = len(sizes)
    _, place, times = np.unique(values, return_inverse=True, return_counts=True)
    use = times[place] > 1
    row, column = np.repeat(np.arange(n), sizes)[use], (np.cumsum(times > 1) - 1)[place[use]]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    both = np.zeros((n, n), np.float32)
    for at in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMNS):
        a, b = np.searchsorted(column, (at, at + COLUMNS))
        part = np.zeros((n, COLUMNS), np.float32)
        part[row[a:b], column[a:b] - at] = 1
        both += part @ part.T
    return both


def _elsewhere(key: int, keys: list[list[int]]) -> np.ndarray:
    """Rows that have a certain smaller key: pairs of them are compared in its list."""
    smaller = [k for own in keys for k in own if k < key]
    if not smaller:
        return np.zeros(len(keys), bool)
    distinct, times = np.unique(np.array(smaller), return_counts=True)
    most = int(distinct[times.argmax()])
    return np.array([most in own for own in keys])


def _pairs_of(t: pa.Table, keys: list[list[int]]):
    """Which pairs of a list's blocks are compared here: rows a..b of the matrix at a time."""
    label, block, own = t.column("label").to_numpy(), t.column("block").to_numpy(), t.column("own").to_numpy()
    i, j = t.column("i")[0].as_py(), t.column("j")[0].as_py()
    away = _elsewhere(t.column("key")[0].as_py(), keys)
    n = len(label)
    for a in range(0, n, 512):
        b = min(n, a + 512)
        use = (label[a:b, None] != label[None, :]) & ~(away[a:b, None] & away[None, :])
        use &= own[a:b, None] | own[None, :]  # two of the band below have a list of their own
        if i != j:
            use &= block[a:b, None] != block[None, :]
        yield a, b, use


#: Rows of blocks, with what each step needs beside.
_BY = ["key", "band", "i", "j"]
_MEMBER = "key long, band int, i int, j int, block int, own boolean, id long, label long, keys array<long>"


def _possible(batches, rule: Rule):
    """Members of blocks that have a possible partner."""
    for t in _lists(batches, *_BY):
        label = t.column("label").to_numpy()
        if t.num_rows < 2 or (label == label[0]).all():
            continue
        sketch = t.column("sketch").combine_chunks()
        sizes = np.diff(sketch.offsets.to_numpy())
        common, n, core = _common(sketch.flatten().to_numpy(), sizes), t.column("n").to_numpy(), t.column("core").to_numpy()
        found = np.zeros(t.num_rows, bool)
        for a, b, use in _pairs_of(t, t.column("keys").to_pylist()):
            use &= SKETCH * common[a:b] >= rule.shared * np.minimum(sizes[a:b, None], sizes[None, :])
            use &= (100 + rule.percent) * np.minimum(core[a:b, None], core[None, :]) >= rule.percent * (n[a:b, None] + n[None, :])
            found |= use.any(axis=0)
            found[a:b] |= use.any(axis=1)
        if found.any():
            yield from t.filter(pa.array(found)).select([*_BY, "block", "own", "id", "label", "keys"]).combine_chunks().to_batches()


def _forest(batches, rule: Rule):
    """Verified links of blocks, as few as join all that are linked."""
    for t in _lists(batches, *_BY):
        if t.num_rows < 2:
            continue
        sets = [_unpacked(x) for x in t.column("names").to_pylist()]
        n = np.array([len(x) for x in sets])
        common = _common(np.concatenate(sets), n)
        above = np.arange(t.num_rows)

        def top(x: int) -> int:
            while above[x] != x:
                above[x] = above[above[x]]
                x = int(above[x])
            return x

        links = []
        for a, b, use in _pairs_of(t, t.column("keys").to_pylist()):
            both = common[a:b]
            use &= 100 * both >= rule.percent * (n[a:b, None] + n[None, :] - both)
            for x, y in zip(*(v.tolist() for v in np.nonzero(use))):
                x, y = top(x + a), top(y)
                if x != y:
                    above[max(x, y)] = min(x, y)
                    links.append((x, y))
        if links:
            ids = t.column("id").to_numpy()
            yield pa.record_batch([pa.array(ids[[x for x, _ in links]], pa.int64()), pa.array(ids[[y for _, y in links]], pa.int64())], names=["a", "b"])


def _alone(sets: DataFrame) -> DataFrame:
    """(id, alone): how many names of a set no other one has, where there are any."""

    def run(batches):
        release()
        for rows in batches:
            for id_, raw in zip(rows.column("id").to_pylist(), rows.column("names").to_pylist()):
                names = _unpacked(raw).view(np.int64)
                yield pa.record_batch([pa.array(names), pa.array(np.full(len(names), id_))], names=["name", "id"])

    each = sets.select("id", "names").mapInArrow(run, "name long, id long")
    return each.groupBy("name").agg(F.count("*").alias("times"), F.min("id").alias("id")).where("times = 1").groupBy("id").agg(F.count("*").alias("alone"))


def _compared(now: DataFrame, keyed: DataFrame, sets: DataFrame, rule: Rule) -> DataFrame:
    """Links between members of one list under different labels, all of them compared."""
    several = now.groupBy("key").agg(F.count("*").alias("members"), F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi and members > 2")
    rows = written(now.join(written(several.select("key"), "open"), "key").select("key", "id", "n", "sketch", "label"), "rest")
    alone = written(_alone(sets.join(rows.select("id").distinct(), "id", "left_semi")), "alone", compact=True)
    rows = rows.join(alone, "id", "left").withColumn("core", F.expr("n - coalesce(alone, 0)")).where(f"100 * core >= {rule.percent} * n")
    # a member stands in its own band and, as a partner for that, in the next
    rows = rows.withColumn("band", F.expr(rule.band)).withColumn("own", F.explode(F.array(F.lit(True), F.lit(False)))).withColumn("band", F.expr("if(own, band, band + 1)"))
    rows = written(rows, "bands")
    least = rows.groupBy("key", "band").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.min("n").alias("any"), F.min(F.when(F.col("own"), F.col("n"))).alias("least")).where("lo < hi and least is not null")
    rows = rows.join(written(least.select("key", "band", "any", "least"), "least"), ["key", "band"])
    rows = written(rows.where(f"{100 + rule.percent} * core >= {rule.percent} * (n + if(own, any, least))").select("key", "band", "own", "id", "n", "core", "label", "sketch"), "rest", compact=True)
    sizes = rows.groupBy("key", "band").agg(F.count("*").alias("members"), F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("key", "band", F.ceil(F.col("members") / BLOCK).cast("int").alias("blocks"))
    rows = rows.join(written(sizes, "blocks"), ["key", "band"]).join(keyed.select("id", "keys"), "id").withColumn("block", F.expr("cast(pmod(xxhash64(id), blocks) as int)"))
    rows = rows.withColumn("other", F.explode(F.expr("sequence(0, blocks - 1)"))).withColumn("i", F.least("block", "other")).withColumn("j", F.greatest("block", "other"))
    rows = rows.select(*_BY, "block", "own", "id", "n", "core", "label", "sketch", "keys").repartition(*_BY).sortWithinPartitions(*_BY)
    chosen = rows.mapInArrow(lambda batches: _possible(batches, rule), _MEMBER)
    full = written(chosen, "possible", compact=True).join(sets, "id").select(*_BY, "block", "own", "id", "label", "keys", "names").repartition(*_BY).sortWithinPartitions(*_BY)
    return full.mapInArrow(lambda batches: _forest(batches, rule), "a long, b long")


def _one_document(own: DataFrame, classes: DataFrame) -> DataFrame:
    """Links between the classes of ids that have several texts."""
    sets = own.where("doc_id is not null and n > 0")
    differ = " or ".join(f"min({c}) < max({c})" for c in ("n", "s1", "s2"))
    ids = written(sets.groupBy("doc_id").agg(F.expr(differ).alias("several")).where("several").select("doc_id"), "several")
    of = written(sets.join(ids, "doc_id").select("doc_id", "n", "s1", "s2").distinct().join(classes.select("id", "n", "s1", "s2"), ["n", "s1", "s2"]).select("doc_id", "id"), "of")
    return of.join(of.groupBy("doc_id").agg(F.min("id").alias("b")), "doc_id").where("id <> b").select(F.col("id").alias("a"), "b")


def _keyed(classes: DataFrame, rule: Rule) -> DataFrame:
    """id, keys (the rarest names of its sketch, as far as others have them) and how frequent its names are."""
    entries = classes.select("id", "n", F.explode("sketch").alias("name"))
    # a written side leaves both sides of a join as plain exchanges, whose long keys are split while it runs
    shared = written(entries.groupBy("name").agg(F.count("*").alias("times")).where("times > 1"), "names")
    known = entries.join(shared, "name").groupBy("id").agg(F.first("n").alias("n"), F.sum("times").alias("score"), F.array_sort(F.collect_list(F.struct("times", "name"))).alias("known"))
    # names of this sketch alone are its rarest and need no list
    own = f"least(n, {SKETCH}) - size(known)"
    return known.withColumn("keys", F.expr(f"slice(known.name, 1, cast(greatest(0, {rule.keys} - ({own})) as int))")).where("size(keys) > 0").select("id", "keys", "score")


def near_groups(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id of every row, by links of that percent or more."""
    rule = Rule(percent)
    own = written(sketches(docs).withColumn("row", F.monotonically_increasing_id()), "sketches")
    classes = written(own.where("doc_id is not null and n > 0").groupBy("n", "s1", "s2").agg(F.min("row").alias("id"), F.min("doc_id").alias("least"), F.any_value("sketch").alias("sketch")), "classes")
    keyed = written(_keyed(classes, rule), "keyed")  # what the links come from is deleted once they are written
    entries = keyed.select("id", "score", F.explode("keys").alias("key"))
    shared = written(entries.groupBy("key").count().where("count > 1").select("key"), "keys")
    meeting = written(entries.join(shared, "key"), "meeting")
    lists = written(meeting.join(classes.select("id", "n", "sketch"), "id").select("key", "id", "n", "score", "sketch"), "lists")
    wanted = classes.join(meeting.select("id").distinct(), "id", "left_semi").select(F.col("least").alias("doc_id"), "id", "n", "s1", "s2")
    sets = written(full_sets(docs, wanted), "sets")
    labels = classes.select("id", F.col("id").alias("label")).limit(0)
    links = written(_one_document(own, classes), "links", compact=True)
    for turn in range(ROUNDS):
        now = lists.join(labels, "id", "left").select("key", "id", "n", "sketch", "score", F.col("label").isNull().alias("free"), F.coalesce("label", "id").alias("label"))
        pick = F.max_by(F.struct("id", "n", "sketch", "label"), F.struct("free", "score", "id"))
        pivots = now.groupBy("key").agg(pick.alias("p"), F.min("label").alias("lo"), F.max("label").alias("hi"), F.count("*").alias("members")).where(f"lo < hi and members > {min(turn, 1) + 1}").select("key", "p")
        pivots = written(pivots, "pivots")  # a list of two is settled by its first
        pairs = now.join(pivots, "key").where("id <> p.id and label <> p.label").where(_plausible(rule, "n", "p.n", "sketch", "p.sketch")).select(F.col("id").alias("a"), F.col("p.id").alias("b")).distinct()
        new = written(verified(pairs, sets, percent), "links", compact=True)
        before, labels = labels, written(_relabelled(labels, new, pivots.select(F.col("p.id").alias("id"), F.col("p.label").alias("label"))), "labels")
        links, found, lists_open = links.union(new), new.count(), pivots.count()
        discard(before, pivots)
        if not found or found * WORTH < lists_open:
            break
    now = lists.join(labels, "id", "left").select("key", "id", "n", "sketch", F.coalesce("label", "id").alias("label"))
    links = links.union(written(_compared(now, keyed, sets, rule), "links", compact=True))
    discard(keyed, shared, meeting, lists, sets)
    groups = classes.select("id", "least", "n", "s1", "s2").join(components(links), "id", "left").withColumn("label", F.coalesce("label", "id"))
    groups = written(groups, "groups")
    least = groups.groupBy("label").agg(F.min("least").alias("component_id"))
    class_of = written(groups.join(least, "label").select(F.col("n").alias("_n"), F.col("s1").alias("_s1"), F.col("s2").alias("_s2"), "component_id"), "class_of")
    return own.join(class_of, F.expr("doc_id is not null and n = _n and s1 = _s1 and s2 = _s2"), "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def _relabelled(labels: DataFrame, links: DataFrame, pivots: DataFrame) -> DataFrame:
    """Each end of a link takes the least label of both ends; pivots have a label from then on."""
    of = lambda end: labels.select(F.col("id").alias(end), F.col("label").alias("l" + end))
    ends = links.join(of("a"), "a", "left").join(of("b"), "b", "left").withColumn("label", F.least(F.coalesce("la", "a"), F.coalesce("lb", "b")))
    return labels.union(ends.select("a", "label")).union(ends.select("b", "label")).union(pivots).groupBy("id").agg(F.min("label").alias("label"))


def without_copies(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """docs with one document of each group, that of least id; rows without id stay."""
    gone = unused(docs, "gone")
    drop = near_groups(docs, percent).where("doc_id is not null and doc_id <> component_id").select(F.col("doc_id").alias(gone)).distinct()
    return docs.join(drop, F.col("doc_id").cast("long") == F.col(gone), "left_anti")


def op7_neardup(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = near_groups(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return groups.select("doc_id", "n_shingles", "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))
