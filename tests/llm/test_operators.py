"""Operators against brute-force versions, on rows with every odd case."""

import hashlib
import math
import random
import re
import string
import subprocess
import sys
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from tallspan.llm import decontaminate, editcounts, fingerprint, html, kernel, licenses, lmscore, neardup, packing, substrings, toxicity

LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
ALNUM = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
SPACED = re.compile("[^\x20\x09-\x0d]+")


def rows_of(df):
    return [(r.doc_id, r.text) for r in df.collect()]


def test_words_and_windows(docs):
    texts = [t or "" for _, t in rows_of(docs)]
    raw = [t.encode() for t in texts]
    data, offsets = np.frombuffer(b"".join(raw), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in raw])))
    starts, ends, names, of_doc = kernel.words(data, offsets, kernel.SPACED_WORD)
    want = [SPACED.findall(t) for t in texts]
    assert np.diff(of_doc).tolist() == [len(w) for w in want]
    flat = [w for ws in want for w in ws]
    assert [data[a:b].tobytes().decode() for a, b in zip(starts, ends)] == flat
    assert len(set(names.tolist())) == len(set(flat)) and len(set(zip(names.tolist(), flat))) == len(set(flat))


# packing


@pytest.mark.parametrize("bound", [{"buffer": 50}, {"buffer_ids": 5000}])
def test_packing(docs, empty, bound):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(packing.tokenizer_path())
    got = packing.packed(docs.coalesce(1), **bound).collect()
    by = defaultdict(list)
    for r in got:
        by[r.doc_id].append(r)
    want = defaultdict(list)
    for i, x in rows_of(docs):
        want[i].append(np.asarray([*t.encode(x or "", add_special_tokens=False).ids, 1], "<u4"))
    for i, all_ids in want.items():
        pieces = sorted((r.start, r.length, r.ids_crc32) for r in by[i])
        expect = []
        if len(all_ids) == 1:
            ids, at = all_ids[0], 0
            for s, n, c in pieces:
                assert s == at and c == zlib.crc32(ids[s : s + n].tobytes())
                at += n
            assert at == len(ids) and all(r.doc_tokens == len(ids) for r in by[i])
        del expect
        assert sum(n for _, n, _ in pieces) == sum(map(len, all_ids))
    seqs = defaultdict(list)
    for r in got:
        seqs[r.sequence_id].append((r.offset, r.length))
    pad = 0
    for s in seqs.values():
        at = 0
        for o, n in sorted(s):
            assert o == at
            at += n
        assert at <= 2048
        pad += 0 if at & (at - 1) == 0 else 2048 - at
    assert pad <= 8 * len(seqs)
    assert packing.packed(empty).count() == 0


def test_best_fit_takes_the_tightest():
    r = random.Random(1)
    sizes = [r.randint(1, 100) for _ in range(300)]
    got = packing.best_fit_decreasing(sizes, 100)
    room: list[int] = []
    want: list[list[int]] = []
    for i in sorted(range(300), key=lambda i: (-sizes[i], i)):
        fit = [k for k in range(len(room)) if room[k] >= sizes[i]]
        if fit:
            k = min(fit, key=lambda k: room[k])
        else:
            k = len(room)
            room.append(100)
            want.append([])
        room[k] -= sizes[i]
        want[k].append(i)
    assert len(got) == len(want) and sorted(sum(sizes[i] for i in w) for w in got) == sorted(100 - x for x in room)


def test_encoder_equals_tokenizer(spark, sf):
    from tokenizers import Tokenizer

    t, e = Tokenizer.from_file(packing.tokenizer_path()), packing.Encoder(packing.tokenizer_path())
    assert e.ranked is not None
    texts = [r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()] + ["", " ", "<|endoftext|> a", "１2 漢字 🙂\n\n  x", "a\x00b"]
    for x in texts:
        assert e.ids(x) == np.asarray(t.encode(x, add_special_tokens=False).ids, "<u4").tobytes()


# decontamination


def brute_hits(text, items):
    win = defaultdict(set)
    for i, t in items:
        w = ALNUM.findall(t.translate(LOW))
        for k in range(max(1, len(w) - 9)) if w else ():
            win[tuple(w[k : k + 10])].add(str(i))
    w = ALNUM.findall((text or "").translate(LOW))
    hit, found = set(), set()
    for n in {len(x) for x in win}:
        for k in range(len(w) - n + 1):
            if tuple(w[k : k + n]) in win:
                hit.update(range(k, k + n))
                found |= win[tuple(w[k : k + n])]
    return len(w), hit, sorted(found)


@pytest.mark.parametrize("block", [1 << 20, 300])
def test_decontamination(spark, docs, empty, block):
    texts = [t for _, t in rows_of(docs) if t]
    items = [(1, texts[0][20:200]), (2, "MIT license"), (3, ""), (4, None), (5, texts[7]), (6, texts[0][20:200]), (None, "ha ha"), (7, "ha " * 12)]
    bench = spark.createDataFrame(items, "item_id long, text string").withColumn("spans", F.lit(1))
    real = [(i, t) for i, t in items if i is not None and t is not None]
    got = decontaminate.contamination(docs, bench, block_bytes=block).collect()
    want = Counter()
    for i, t in rows_of(docs):
        n, hit, found = brute_hits(t, real)
        want[(i, n, tuple(sorted(hit)), tuple(found))] += 1
    assert want == Counter((r.doc_id, r.n_words, tuple(sorted(k for s in r.spans for k in range(s.start, s.stop))), tuple(r["items"])) for r in got)
    assert decontaminate.contamination(empty, bench).count() == 0
    assert {r.n_words > 0 and len(r.spans) for r in decontaminate.contamination(docs, bench.limit(0)).collect()} <= {0, False}
    clean = decontaminate.decontaminated(docs, bench, window=10)
    assert clean.columns == docs.columns and clean.count() == docs.count()
    assert all(not brute_hits(r.text, [x for x in real if len(ALNUM.findall(x[1])) >= 10])[1] for r in clean.collect())


def test_decontamination_does_not_depend_on_blocks(spark, docs):
    w = [f"w{k}" for k in range(60)]
    texts = [" ".join(w), " ".join([*w[:5], *w[20:32], *w[5:10]]), None, "w1 w2"]
    # the second passage overlaps the first, the third is whole only once the first is cut
    items = [(1, " ".join(w[20:32])), (2, " ".join(w[28:40])), (3, " ".join(w[:10]))]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("n_chars", F.length("text").cast("long"))
    bench = spark.createDataFrame(items, "item_id long, text string").coalesce(1)
    got = [{x.doc_id: x.text for x in decontaminate.decontaminated(df, bench, block_bytes=b).collect()} for b in (1 << 20, 1)]
    cut = [" ".join([*w[10:20], *w[40:]]), " ".join(w[:10])]
    assert [" ".join((got[0][i]).split()) for i in (0, 1)] == cut and got[0][2] is None and got[0][3] == "w1 w2"
    assert got[0] == got[1]
    bench = spark.createDataFrame([(i, r.text) for i, r in enumerate(docs.where("length(text) > 100").limit(20).collect())], "item_id long, text string")
    some = [sorted((str(x.doc_id), str(x.text)) for x in decontaminate.decontaminated(docs, bench, block_bytes=b).collect()) for b in (1 << 24, 300)]
    assert some[0] == some[1]


def test_index_locates():
    r = np.random.default_rng(2)
    seq = np.append(r.integers(2, 6, 300), 0)
    ix = decontaminate.FMIndex(seq, 6)
    for n in (1, 2, 3, 5):
        pat = seq[10 : 10 + n]
        lo, hi = ix.search(pat[None, :], np.array([n]))
        at = sorted(ix.locate(np.arange(lo[0], hi[0])).tolist())
        assert at == [k for k in range(301 - n) if (seq[k : k + n] == pat).all()]


# toxicity


def test_toxicity_learns_and_separates(spark):
    r = random.Random(3)
    vocab = ["".join(r.choice("aeioulnrst") for _ in range(r.randint(2, 7))) for _ in range(500)]
    rows, labels = [], []
    for i in range(900):
        w = [r.choice(vocab) for _ in range(30)]
        bad = i % 5 == 0
        if bad:
            w[r.randrange(30)] = r.choice(["vilefool", "badmonger", "zurkling", "zurkheim", "zurkert"])
        rows.append((i, " ".join(w)))
        labels.append((i, int(bad)))
    d = spark.createDataFrame(rows, "doc_id long, text string")
    lab = spark.createDataFrame([*labels, (None, 1), (3, None)], "doc_id long, toxic int")
    lex = toxicity.learn(*toxicity.training_rows(d, lab))
    got = {x.doc_id: x.score for x in toxicity.scored(d, lex).collect()}
    held = [(i, y) for i, y in labels if zlib.crc32(str(i).encode()) % 3 == 1]
    assert all((got[i] >= toxicity.TOXIC) == bool(y) for i, y in held)
    s = toxicity.Scorer(lex)
    clean = "arn loste runit"
    assert s.score(f"{clean} vilefool {clean}")[0] >= 0.7
    assert s.score(f"{clean} vilefol {clean}")[0] >= 0.7  # a letter lost
    assert s.score(f"{clean} v1lef00l! {clean}")[0] >= 0.7  # symbols for letters
    assert s.score(f'{clean} he said "vilefool" and left {clean}')[0] < 0.7  # a quotation
    assert s.score(clean)[0] < 0.7 and s.score("")[0] < 0.7
    assert s.score("zurkonia " + clean)[0] >= 0.7  # an unseen ending of a learned beginning
    assert toxicity.without_toxic(d, lex).count() == sum(1 for v in got.values() if v < 0.7)


def test_misspellings_within_learned_beginnings():
    r = random.Random(4)
    vocab = ["".join(r.choice("aeioulnrst") for _ in range(r.randint(2, 7))) for _ in range(500)]
    tokens, samples = {}, []
    for i in range(900):
        w = [r.choice(vocab) for _ in range(30)]
        if i % 5 == 0:
            w[r.randrange(30)] = r.choice(["zurkling", "zurkheim", "zurkert", "vilefool"])
        samples.append((np.array([tokens.setdefault(x, len(tokens)) for x in w], np.int32), int(i % 5 == 0)))
    lex = toxicity.learn(samples, list(tokens))
    s = toxicity.Scorer(lex)
    for w in ("zrukling", "zukrheim", "zrukert", "vielfool"):
        assert lex.kind(w)[0] == "~" and s.score(f"arn loste {w} runit")[0] >= toxicity.TOXIC
    assert toxicity.Lexicon({"zurkle"}, [], {}, set(), 0.0).kind("zrukleton") == "~zurkle*"


def test_prefilter_passes_all_that_the_automaton_finds():
    r = random.Random(9)
    terms, nodes = ["badmonger", "vilefool", "zurkl", "quarrelsomely"], {"flumdi", "grobletas", "badmonger\0", "vilefool\0", "zurkl\0", "quarrelsomely\0"}
    lex = toxicity.Lexicon(nodes, terms, {}, set(), 0.0)
    assert lex.kind("xadmonegr") == "~badmonger"

    def edited(w):
        k, kind = r.randrange(len(w)), r.randrange(4)
        put = r.choice("abcxyz")
        return [w[:k] + w[k + 1 :], w[:k] + put + w[k:], w[:k] + put + w[k + 1 :], w[:k] + w[k : k + 2][::-1] + w[k + 2 :]][kind]

    for _ in range(20_000):
        w = edited(r.choice([*terms, "flumdi", "grobletas", "flumdinek", "grobletasse"]))
        w = edited(w) if r.random() < 0.6 else w
        assert not lex.trie.near(w) or lex.possible(w), w


def test_toxicity_without_labels(spark, docs, empty):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    lex = toxicity.learn(*toxicity.training_rows(docs, none))
    assert {r.score for r in toxicity.scored(docs, lex).collect()} == {0.0}
    assert toxicity.scored(docs, lex).count() == docs.count() and toxicity.scored(empty, lex).count() == 0
    assert toxicity.without_toxic(docs, lex).columns == docs.columns


def test_learning_leaves_no_memory_on_the_driver():
    """Anonymous memory of a driver's Python that has learned from a full sample: afterwards, and at most."""
    code = """
import random, re, threading, time, types
import numpy as np
from tallspan.llm import toxicity

def now():
    return sum(map(int, re.findall(r"Pss_(?:Anon|Shmem): +(\\d+)", open("/proc/self/smaps_rollup").read()))) / 1024

def sample(*_):
    r = np.random.default_rng(3)
    rows = [(np.minimum(r.zipf(1.2, 500) - 1, 449_999).astype(np.int32), i % 2) for i in range(toxicity.TRAIN_ROWS)]
    for k, (ids, y) in enumerate(rows):
        ids[-60:] = 150_000 + (k * 37 + np.arange(60)) % 300_000
    return rows, [f"w{k:x}" for k in range(450_000)]

before, most = now(), [0]
def watch():
    while True:
        most[0] = max(most[0], now())
        time.sleep(0.02)
threading.Thread(target=watch, daemon=True).start()
toxicity.training_rows = sample
toxicity.fitted(types.SimpleNamespace(read=types.SimpleNamespace(parquet=lambda path: None)), "")
print(now() - before, most[0] - before)
"""
    out = subprocess.run([sys.executable, "-c", code], capture_output=True, text=True, check=True, timeout=300)
    left, most = map(float, out.stdout.split())
    assert left < 60 and most < 190, (left, most)


def test_automaton_equals_distance():
    def distance(a, b):
        d = {(i, j): max(i, j) for i in range(len(a) + 1) for j in range(len(b) + 1) if not i or not j}
        for i in range(1, len(a) + 1):
            for j in range(1, len(b) + 1):
                d[i, j] = min(d[i - 1, j] + 1, d[i, j - 1] + 1, d[i - 1, j - 1] + (a[i - 1] != b[j - 1]))
                if i > 1 and j > 1 and a[i - 1] == b[j - 2] and a[i - 2] == b[j - 1]:
                    d[i, j] = min(d[i, j], d[i - 2, j - 2] + 1)
        return d[len(a), len(b)]

    r = random.Random(8)
    terms = ["abcde", "abcdefghi", "bacad", "cc"]
    trie = toxicity.TermTrie(terms)
    for _ in range(1500):
        w = "".join(r.choice("abcdefghi") for _ in range(r.randint(1, 10))) if r.random() < 0.5 else "".join(c for c in r.choice(terms) if r.random() > 0.15)
        assert trie.near(w) == sorted((distance(t, w), t) for t in terms if toxicity.distance_limit(t) and distance(t, w) <= toxicity.distance_limit(t))


# fingerprints


def test_fingerprints(spark, docs, empty):
    rows = fingerprint.fingerprints(docs).collect()
    assert len(rows) == docs.count()
    order = sorted(((i is not None, i or 0, t or "") for i, t in rows_of(docs)))
    want = Counter()
    for k, (has, i, t) in enumerate(order):
        nxt, half = order[(k + 1) % len(order)][2], len(t) // 2
        want[(i if has else None, len(t), hashlib.sha256((t[: len(t) - half] + nxt[:half]).encode()).hexdigest())] += 1
    assert Counter((r.doc_id, r.n_chars, r.edited_sha256) for r in rows) == want
    texts = {(i, len(t or "")): t or "" for i, t in rows_of(docs)}  # an id may have several texts
    seen = {}
    for r in rows:
        assert 0 <= r.near_edited <= 1 and 0 <= r.near_next <= 1
        assert seen.setdefault(texts[r.doc_id, r.n_chars], r.fingerprint) == r.fingerprint
    assert fingerprint.fingerprints(empty).count() == 0
    assert fingerprint.fingerprints(docs.limit(1)).count() == 1


def test_fingerprint_follows_order_and_occurrence(spark):
    r = random.Random(4)
    w = [f"w{r.randrange(300)}" for _ in range(400)]
    moved = w[200:] + w[:200]
    one = w.copy()
    one[50] = "other"
    df = spark.createDataFrame([(0, " ".join(w)), (1, " ".join(one)), (2, " ".join(moved)), (3, " ".join(random.Random(9).sample(w, 400)))], "doc_id long, text string")
    f = fingerprint.with_fingerprint(df, "text", "f")
    p = f.alias("a").crossJoin(f.alias("b")).where("a.doc_id = 0").select("b.doc_id", F.expr(fingerprint.likeness("a.f", "b.f")).alias("x"))
    x = {r.doc_id: r.x for r in p.collect()}
    assert x[0] == 1 and x[1] > 0.85 and x[1] > x[2] > x[3]


@pytest.mark.parametrize("size", [1, 7, 1000])
def test_successors_over_ranges(spark, size):
    ids = random.Random(size).sample(range(-500, 5000), 60)
    df = spark.createDataFrame([(i, str(i)) for i in ids], "doc_id long, text string")
    got = {r.doc_id: r.next_text for r in fingerprint.with_successor(df, ["text"], size).collect()}
    s = sorted(ids)
    assert got == {i: str(s[(k + 1) % len(s)]) for k, i in enumerate(s)}


# substrings


def brute_removed(rows):
    starts = {}
    for i, t in rows:
        w = SPACED.findall(t or "")
        for k in range(len(w) - 12):
            x = tuple(w[k : k + 13])
            if i is not None:
                starts[x] = min(starts.get(x, i), i)
    out = []
    for i, t in rows:
        w = SPACED.findall(t or "")
        gone = set()
        for k in range(len(w) - 12):
            if i is not None and starts[tuple(w[k : k + 13])] < i:
                gone.update(range(k, k + 13))
        out.append((i, len(w), len(gone), " ".join(x for k, x in enumerate(w) if k not in gone)))
    return Counter(out)


def test_substrings(docs, empty):
    with pytest.raises(ValueError):
        substrings.repeats_removed(docs)
    got = substrings.repeats_removed(docs.drop(*substrings.RESULT))
    assert Counter((r.doc_id, r._n_words, r._n_removed, r._kept) for r in got.collect()) == brute_removed(rows_of(docs))
    assert substrings.repeats_removed(empty.drop(*substrings.RESULT)).count() == 0
    kept = substrings.without_repeats(docs)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {i for i, n, g, k in brute_removed(rows_of(docs)) if not g or k}


def test_repeats_have_equal_symbols_in_each_round():
    """Runs and pairs of a passage are named alike wherever it stands, but at its rims; a symbol's name means one word sequence."""
    r = np.random.default_rng(6)
    for alphabet in (2, 4, 300):
        word = lambda n: r.integers(0, alphabet, n)  # noqa: E731, B023
        passage = np.concatenate((word(30), np.full(5, 1), word(30)))
        texts = [np.concatenate((word(20 + k), passage, word(20))) for k in range(6)]
        flat = np.concatenate(texts)
        of_doc = np.concatenate(([0], np.cumsum([len(t) for t in texts])))
        names = kernel.mix(flat.astype(np.uint64) + np.uint64(5))
        means, runs = {}, 0
        for level, s in enumerate(substrings.symbols(names, of_doc, 3)):
            # symbols tile the words, within documents
            assert (s.start[1:] == s.end[:-1]).all() and s.start[0] == 0 and s.end[-1] == len(flat)
            assert set(of_doc[:-1].tolist()) <= set(s.start.tolist())
            for a, b, x in zip(s.start.tolist(), s.end.tolist(), s.name.tolist()):
                assert means.setdefault(x, tuple(flat[a:b])) == tuple(flat[a:b])
                runs += b - a > 2 and len(set(flat[a:b].tolist())) == 1
            inside = []
            for k in range(6):
                at = int(of_doc[k]) + 20 + k
                use = (s.lo >= at) & (s.hi <= at + len(passage))
                inside.append(sorted(zip((s.start[use] - at).tolist(), (s.end[use] - at).tolist(), s.name[use].tolist(), (s.lo[use] - at).tolist(), (s.hi[use] - at).tolist())))
            assert all(x == inside[0] for x in inside) and len(inside[0]) > (0 if level == 2 else 4)
        assert runs


def test_keys_are_symbols_with_their_stretch():
    r = np.random.default_rng(4)
    names = kernel.mix(r.integers(0, 200, 4000).astype(np.uint64))
    of_doc = np.array([0, 4000])
    at, keys = substrings.window_keys(names, of_doc)
    of = substrings._stretches(names)
    by = {}
    for s in substrings.symbols(names, of_doc):
        for lo, hi, x in zip(s.lo.tolist(), s.hi.tolist(), s.name):
            if 0 <= lo and hi - lo <= 13:
                by.setdefault(int(kernel.mix(np.array([x]) + of(np.array([lo]), np.array([hi])))[0] >> np.uint64(1)), []).append((lo, hi))
    of_symbol = [k for k, x in zip(at.tolist(), keys.tolist()) if any(k <= lo and hi <= k + 13 for lo, hi in by.get(x, []))]
    assert len(of_symbol) > 0.97 * len(at)


def test_windows_always_have_keys():
    r = np.random.default_rng(1)
    for alphabet in (1, 2, 3, 5, 50):
        names = kernel.mix(r.integers(0, alphabet, 3000).astype(np.uint64))
        if alphabet == 5:  # the same passages at many places
            some = names[:200].copy()
            for a in range(400, 2900, 231):
                names[a : a + 60] = some[a % 97 : a % 97 + 60]
        at, keys = substrings.window_keys(names, np.array([0, 1000, 1005, 3000]))
        assert len(at) == 988 + 1983 and (keys != np.uint64(2**64 - 1)).all()
        seen = {}
        for a, k in zip(at.tolist(), keys.tolist()):
            assert seen.setdefault(names[a : a + 13].tobytes(), k) == k


# near duplicates


def brute_groups(rows, percent=85):
    sets = {}
    for i, t in rows:
        w = SPACED.findall((t or "").translate(LOW))
        sets.setdefault(i, set()).add(frozenset(tuple(w[k : k + 5]) for k in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else []))
    ids = [i for i in sets if i is not None]
    top = {i: i for i in ids}

    def find(x):
        while top[x] != x:
            x = top[x]
        return x

    for i in ids:
        for j in ids:
            if i < j:
                for a in sets[i]:
                    for b in sets[j]:
                        if a and b and 100 * len(a & b) >= percent * len(a | b):
                            x, y = find(i), find(j)
                            top[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("by_blocks", [False, True])
def test_near_duplicates(docs, empty, monkeypatch, by_blocks):
    if by_blocks:  # links of lists of more than two come from comparing them in full
        monkeypatch.setattr(neardup, "BLOCK", 8)
        monkeypatch.setattr(neardup, "WORTH", 0)
        monkeypatch.setattr(neardup, "_relabelled", lambda labels, links, pivots: labels)
    got = neardup.near_groups(docs).collect()
    want = brute_groups(rows_of(docs))
    assert len(got) == docs.count()
    assert {r.doc_id: r.component_id for r in got if r.doc_id is not None} == want
    assert neardup.near_groups(empty).count() == 0
    kept = neardup.without_copies(docs)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {*want.values(), None}


def test_near_duplicates_of_ids_with_several_texts(spark):
    a, b = (" ".join(f"{x}{k}" for k in range(60)) for x in "ab")
    rows = [(1, a), (1, b), (3, b + " more"), (5, a + " more"), (5, a + " more"), (7, "quite other words than any of these"), (None, a)]
    got = neardup.near_groups(spark.createDataFrame(rows, "doc_id long, text string").repartition(3)).collect()
    assert sorted((r.doc_id or 0, r.component_id or 0) for r in got) == [(0, 0), (1, 1), (1, 1), (3, 1), (5, 1), (5, 1), (7, 7)]


def test_lists_of_a_common_passage_stay_short(spark):
    """Texts that share one passage meet under rarer names: what is made grows with the texts, not with their pairs."""
    r = random.Random(12)
    shared = [f"s{k}" for k in range(20)]
    texts = [" ".join(shared + [f"t{i}x{k}" for k in range(60)]) for i in range(300)]
    # and near copies of one text, with edits of their own
    base = [f"b{k}" for k in range(200)]
    for i in range(300):
        w = base.copy()
        for j in range(r.randrange(6)):
            w[r.randrange(200)] = f"e{i}x{j}"
        texts.append(" ".join(w))
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(4)
    got = {x.doc_id: x.component_id for x in neardup.near_groups(df).collect()}
    assert got == brute_groups(list(enumerate(texts)))
    own = neardup.sketches(df)
    keyed = neardup._keyed(own.withColumnRenamed("doc_id", "id"), neardup.Rule(85))
    assert keyed.where("id < 300").count() < 10 and keyed.where("id >= 300 and size(keys) between 1 and 15").count() > 250


def test_recall_of_sketches():
    """Of pairs at just the least similarity none of 20,000 has too few names in common (the stated chance is 3e-7)."""
    rng = np.random.default_rng(5)
    for percent, n, both in ((85, 185, 170), (80, 180, 160)):
        rule, missed = neardup.Rule(percent), 0
        assert 100 * both == percent * (2 * n - both) or 100 * both >= percent * (2 * n - both)
        for _ in range(20_000):
            u = np.sort(rng.choice(1 << 40, 2 * n - both, replace=False))
            only = rng.permutation(len(u))[: 2 * (n - both)]
            in_x, in_y = np.ones(len(u), bool), np.ones(len(u), bool)
            in_x[only[: n - both]], in_y[only[n - both :]] = False, False
            x, y = u[in_x][:24], u[in_y][:24]
            missed += len(np.intersect1d(x, y, assume_unique=True)) < rule.shared
        assert missed == 0


def test_near_duplicates_by_percent(spark):
    r = random.Random(11)
    rows, want = [], {50: set(), 80: set(), 85: set()}
    for i in range(0, 240, 2):
        # b replaces the last words of a: 5-word shingles in common follow from the number of kept ones
        kept, n = r.randint(60, 200), 200
        a = [f"a{i}x{k}" for k in range(n)]
        b = a[:kept] + [f"b{i}x{k}" for k in range(n - kept)]
        rows += [(i, " ".join(a)), (i + 1, " ".join(b))]
        both = max(0, kept - 4)
        for p in want:
            if 100 * both >= p * (2 * (n - 4) - both):
                want[p].add(i + 1)
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert want[50] > want[80] > want[85]
    for p, gone in want.items():
        kept = {x.doc_id for x in neardup.without_copies(df, p).collect()}
        assert kept == set(range(240)) - gone
    stage = corpus_pipeline.near_duplicates(spark, df, "")
    assert {x.doc_id for x in stage.collect()} == set(range(240)) - want[80]


def test_near_duplicate_rule(spark):
    assert (neardup.Rule(85).shared, neardup.Rule(80).shared, neardup.Rule(100).shared, neardup.Rule(1).shared) == (10, 8, 24, 1)
    for p in (50, 80, 85, 95):
        rule = neardup.Rule(p)
        chance = [sum(math.comb(24, k) * (p / 100) ** k * (1 - p / 100) ** (24 - k) for k in range(n)) for n in (rule.shared, rule.shared + 1)]
        assert chance[0] <= 3e-7 < chance[1]
        # keys: two sketches with that many names in common have one among their rarest of so many
        sizes = spark.range(1, 200).selectExpr("id n", f"{rule.keys} k", f"{rule.band} b").collect()
        band = {r.n: r.b for r in sizes}
        for r in sizes:
            partners = [m for m in range(1, 200) if 100 * min(m, r.n) >= p * max(m, r.n)]
            least = min((rule.shared if max(m, r.n) >= 24 else math.ceil(p * max(m, r.n) / 100)) for m in partners)
            assert r.k >= min(24, r.n) - least + 1 and all(abs(band[m] - r.b) <= 1 for m in partners)


# licences


def test_licenses(docs, empty):
    got = Counter((r.doc_id, r.n_words, tuple(sorted(r.base_starts)), ",".join(r.base_labels)) for r in licenses.scanned(docs).collect())
    want = Counter()
    for i, t in rows_of(docs):
        w = ALNUM.findall((t or "").translate(LOW))
        places, labels = [], set()
        for phrase, label in licenses.BASE.items():
            p = phrase.split()
            for k in range(len(w) - len(p) + 1):
                if w[k : k + len(p)] == p:
                    places.append(k)
                    labels.add(label)
        want[(i, len(w), tuple(sorted(places)), ",".join(sorted(labels)))] += 1
    assert got == want
    assert licenses.scanned(empty).count() == 0
    assert all(0 <= r.score <= 1 and set(r.base_labels) <= set(r["labels"]) for r in licenses.scanned(docs).collect())


# pages


def test_pages(spark):
    w = html.learn(html.labelled_pages())
    page = "<html><head><title>T</title><script>var a='<p>no</p>';</script></head><body><div class='cookie-notice'>We use cookies</div><nav><a href=/>Home</a></nav><article><header><h1>Head &amp; more</h1></header><p>One two<br>three wo<b>rd</b>s <p>five  six\n seven</p><div class=ad>buy now</div><ul><li>a</li><li>b</li></ul><section id=comments><p>I disagree with all of this</p></section><p>last words of it</p></article><aside>more to read</aside><form>mail me</form><footer>&copy; us</footer></body></html>"
    want = "Head & more One two three words five six seven a b last words of it"
    assert html.extract(page, w) == want
    rows = [(1, "u", page), (2, None, None), (3, "v", ""), (4, "w", "<p>unclosed <scr"), (5, "x", "<script>x"), (6, "y", "no tags &lt;here&gt;"), (1, "u", page)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    got = sorted((r.page_id, r.text) for r in html.main_text(df).collect())
    assert got == [(1, want), (1, want), (2, ""), (3, ""), (4, "unclosed"), (5, ""), (6, "no tags <here>")]
    assert html.main_text(df.limit(0)).count() == 0


@pytest.mark.parametrize("open_, close, title", [
    ("<article class='has-sidebar share-enabled'>", "</article>", "<h1>A title here</h1>"),
    ("<div class='main-sidebar-content'>", "</div>", "<h1>A title here</h1>"),
    ("<article class='post'>", "</article>", "<div class='post-header'><h1>A title here</h1></div>"),
    ("<main><div class='entryContent'>", "</div></main>", "<h2>A title here</h2>"),
    ("<section class='is-open no-comments article-body'>", "</section>", "<h1>A title here</h1>"),
    ("<div id='story-text'>", "</div>", "<h1>A title here</h1>"),
])
def test_pages_of_other_layouts(open_, close, title):
    """Layouts that are in no labelled page."""
    w = html.learn(html.labelled_pages())
    body = "".join(f"<p>Sentence {k} of a text that goes on for some words more.</p>" for k in range(4))
    want = " ".join(["A title here", *(f"Sentence {k} of a text that goes on for some words more." for k in range(4))])
    for aside in ("<aside>more to read</aside>", "<div class='site-sidebar'>more to read</div>", "<div id='commentList'><p>I disagree with all of it</p></div>", "<div class='top-banner ad'>" + "buy now " * 50 + "</div>"):
        page = f"<html><body><div class='site-header'>Our site</div><nav><a href=/>Home</a></nav>{open_}{title}{body[:len(body) // 4 * 2]}{aside}{body[len(body) // 4 * 2:]}{close}{aside}<div class='page-footer'>us</div></body></html>"
        assert html.extract(page, w) == want, aside


# language model and counts


def chains(n, seed=2):
    r = random.Random(seed)
    nxt = {f"w{k}": [f"w{r.randrange(40)}" for _ in range(2)] for k in range(40)}

    def chain():
        w = ["w0"]
        while len(w) < 300:
            w.append(r.choice(nxt[w[-1]]))
        return w

    return [chain() for _ in range(n)]


def test_pseudo_likelihood(spark, docs, empty):
    every = chains(170)
    shuffled = [random.Random(k).sample(w, len(w)) for k, w in enumerate(every[:20])]
    train = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(every[:150])], "doc_id long, text string").repartition(2)
    of, share = lmscore.classes(lmscore.counts(train))
    flat = lmscore.train(train, of)
    fresh = spark.createDataFrame([(i, " ".join(w)) for i, w in enumerate(every[150:] + shuffled)], "doc_id long, text string")
    s = {x.doc_id: x.mean_log for x in lmscore.scored(fresh, flat, of, share).collect()}
    assert min(s[i] for i in range(20)) > max(s[i] for i in range(20, 40))
    # unseen documents score better than by their words' counts alone
    n = Counter(x for w in every[:150] for x in w)
    alone = [np.mean([np.log((n[x] + 1) / (sum(n.values()) + len(n) + 1)) for x in w]) for w in every[150:]]
    assert all(s[i] > alone[i] + 0.3 for i in range(20))
    # however the input is partitioned
    again = lmscore.train(train.repartition(5), of)
    assert np.abs(again - flat).max() < 1e-4
    got = lmscore.pseudo_likelihood(docs).collect()
    assert len(got) == docs.count() and all(x.mean_log is None or x.mean_log < 0 for x in got)
    assert lmscore.pseudo_likelihood(empty).count() == 0


def test_scores_equal_plain_loops(spark):
    """The summed log-probabilities, word by word, from the weights and counts alone."""
    texts = [" ".join(w[:40]) for w in chains(12, 5)] + ["", "w1", "w3 w3", None]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    of, share = lmscore.classes(lmscore.counts(df))
    flat = lmscore.train(df, of)
    embed, bias, out, out_bias, inner, inner_bias = lmscore.Network(of, flat).parts
    vocab = sorted({x for t in texts for x in (t or "").split()})
    raw = [x.encode() for x in vocab]
    names = kernel.words(np.frombuffer(b"".join(raw), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in raw]))), kernel.SPACED_WORD)[2]
    _, ids, cells = of.look(names)
    row, cell = dict(zip(vocab, ids.tolist())), dict(zip(vocab, cells.tolist()))
    n = Counter(x for t in texts for x in (t or "").split())
    mass = Counter()
    for x in vocab:
        mass[cell[x]] += n[x] + 1
    for x in range(of.first, of.cells):
        mass[x] += 1
    for r in lmscore.scored(df, flat, of, share).collect():
        w, total = (texts[r.doc_id] or "").split(), 0.0
        for i, x in enumerate(w):
            h = bias.astype(float)
            for j, by in enumerate((-2, -1, 1, 2)):
                h = h + embed[j, row[w[i + by]] if 0 <= i + by < len(w) else of.ids]
            h = np.tanh(h)
            c, k = divmod(cell[x], of.classes)
            first, second = np.exp(h @ out + out_bias), np.exp(h @ inner[c] + inner_bias[c])
            total += math.log(first[c] / first.sum()) + math.log(second[k] / second.sum()) + math.log((n[x] + 1) / mass[cell[x]])
        assert r.n_words == len(w) and math.isclose(r.log_likelihood, total, rel_tol=1e-4, abs_tol=1e-6)


def test_gradients():
    """A step follows the falling loss: against differences of the loss in single weights."""
    rng = np.random.default_rng(3)
    n = rng.integers(1, 50, 300)
    of = lmscore.Vocabulary(rng.integers(1, 1 << 62, 300).astype(np.uint64), n, 300, int(n.sum()))
    cells, ids = rng.choice(of.of, 200), rng.integers(0, 300, 200).astype(np.int32)
    around = np.full((4, 200), of.ids, np.int32)
    for j, by in enumerate(lmscore.PLACES):
        t = np.arange(200)
        ok = (t + by >= 0) & (t + by < 200) & ((t + by) // 50 == t // 50)
        around[j, ok] = ids[t[ok] + by]
    flat = lmscore.Network(of).flat
    trainer = lmscore.Trainer(of, flat)
    trainer.step(cells, ids, around, 0, 200)
    moved = trainer.net.flat - flat
    loss = lambda f: -lmscore.Network(of, f.astype(np.float32)).log_chances(around, cells).mean()
    assert loss(trainer.net.flat) < loss(flat)
    for k in np.argsort(-np.abs(moved))[:: 4000][:30]:
        up, down = flat.copy(), flat.copy()
        up[k] += 0.01
        down[k] -= 0.01
        if abs(moved[k]) > 1e-4:
            assert np.sign(loss(up) - loss(down)) == -np.sign(moved[k])


def test_run_sums_equal_plain_loops():
    r = np.random.default_rng(2)
    for n, most in ((1, 1), (50, 3), (4000, 90), (600, 1), (900, 10_000)):
        keys, x = r.integers(0, most, n).astype(np.int32), r.standard_normal((n, 8)).astype(np.float32)
        order = np.argsort(keys, kind="stable")
        got, sums = lmscore._run_sums(keys[order], order, x)
        want = {k: x[keys == k].astype(float).sum(axis=0) for k in set(keys.tolist())}
        assert sorted(got.tolist()) == sorted(want) and all(np.allclose(v, want[k], atol=1e-4) for k, v in zip(got.tolist(), sums))


def test_no_work_of_a_step_grows_with_classes_times_calls(monkeypatch):
    """Both softmaxes are taken over whole steps: two calls a step, however many classes its words have."""
    calls = []
    monkeypatch.setattr(lmscore, "_exp", lambda x, most, real=lmscore._exp: calls.append(len(x)) or real(x, most))
    rng = np.random.default_rng(4)
    of = lmscore.Vocabulary(rng.integers(1, 1 << 62, 3000).astype(np.uint64), np.full(3000, 7), 3000, 21_000)
    cells, ids, around = rng.choice(of.of, 500), np.arange(500, dtype=np.int32), np.full((4, 500), of.ids, np.int32)
    flat = lmscore.Network(of).flat
    lmscore.Trainer(of, flat).step(cells, ids, around, 0, 500)
    lmscore.Network(of, flat).log_chances(around, cells)
    assert len(np.unique(cells // of.classes)) > 50 and calls == [500] * 4


@pytest.mark.parametrize("head", [1 << 18, 20, 0])
def test_words_have_their_own_counts(spark, monkeypatch, head):
    monkeypatch.setattr(lmscore, "HEAD", head)
    r = random.Random(6)
    vocab = [f"w{k}" for k in range(30_000)]  # more words than the least number of embeddings
    texts = [" ".join(vocab[a : a + 300]) for a in range(0, 30_000, 300)] + [" ".join(vocab[k] for k in r.choices(range(200), k=400)) for _ in range(20)]
    want = Counter(w for t in texts for w in t.split())
    train = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    count = lmscore.counts(train)
    raw = [w.encode() for w in vocab]
    names = kernel.words(np.frombuffer(b"".join(raw), np.uint8), np.concatenate(([0], np.cumsum([len(x) for x in raw]))), kernel.SPACED_WORD)[2]
    assert {x.name: x.n for x in count.collect()} == {n: want[w] for w, n in zip(vocab, names.view(np.int64).tolist())}
    of, share = lmscore.classes(count)
    assert (share is None) == (head > 30_000)
    class_of = of.look(names)[2]
    # the shares of a cell's words, and of one that was not counted, add up to 1
    mass = np.bincount(class_of, weights=[want[w] + 1 for w in vocab], minlength=of.cells)
    mass[of.first :] += 1
    assert np.allclose(np.log(mass[class_of]), of.log_mass[class_of])
    flat = lmscore.Network(of).flat
    # words without neighbours: in one cell, scores differ by the counts alone
    alone = spark.createDataFrame([*enumerate(vocab), (30_000, "unseen"), (0, "w0")], "doc_id long, text string").repartition(4)
    got = lmscore.scored(alone, flat, of, share).collect()
    assert len(got) == 30_002 and sum(x.doc_id == 0 for x in got) == 2
    by = defaultdict(set)
    for x in got:
        if x.doc_id < 30_000:
            by[class_of[x.doc_id]].add(round(x.log_likelihood - np.log(want[vocab[x.doc_id]] + 1), 4))
    assert all(max(v) - min(v) < 3e-4 for v in by.values())


def test_vocabulary_sets_the_model_size():
    sizes = [lmscore.Vocabulary(np.zeros(0, np.uint64), np.zeros(0, np.int64), n, 10 * n) for n in (10**3, 10**6, 10**7, 10**9)]
    assert [v.ids for v in sizes] == [1 << 14, 1 << 14, 1 << 16, 1 << 19]
    assert [v.classes for v in sizes] == [64, 64, 120, 360]


def test_edit_counts(spark, docs):
    from tokenizers import Tokenizer

    c = editcounts.Counter(editcounts.tokenizer_path())
    r = random.Random(1)
    alphabet = ["a", " ", "\n", "'", "'s", "re", "1", "é", "  ", "!", "漢", "<|endof", "text|>", "<|endoftext|>"]
    whole = Tokenizer.from_file(editcounts.tokenizer_path())
    for _ in range(600):
        text = "".join(r.choice(alphabet) for _ in range(r.randint(0, 40)))
        e = editcounts.EditableText(text, c)
        for _ in range(4):
            a = r.randint(0, len(text))
            b, put = min(len(text), a + r.choice([0, 0, 1, 2, 30])), "".join(r.choice(alphabet) for _ in range(r.randint(0, 6)))
            text = text[:a] + put + text[b:]
            assert e.edit(a, b, put) == len(whole.encode(text, add_special_tokens=False).ids) and e.text() == text
    texts = ["a <|endoftext|> b", "<|endoftext|><|endoftext|>", "<|endoftext", ""]
    added = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").withColumn("edits", F.expr("array(named_struct('start', 14, 'stop', 14, 'put', '|> '))"))
    for x in editcounts.edited_counts(added).collect():
        t = texts[x.doc_id]
        assert (x.n_tokens, x.n_tokens_edited) == tuple(len(whole.encode(y, add_special_tokens=False).ids) for y in (t, t[:14] + "|> " + t[14:]))
    edits = F.array(F.struct(F.lit(5).alias("start"), F.lit(2).alias("stop"), F.lit("x").alias("put")), F.lit(None))
    got = editcounts.edited_counts(docs.withColumn("edits", edits)).collect()
    assert len(got) == docs.count()
    long = [x for x in got if x.n_pre_tokens > 5000]
    assert long and all(x.n_encoded < 20 for x in long)


def test_stages_keep_columns_of_any_name(spark, docs, sf):
    """Columns that have the names of the operators' own come out as they went in."""
    own = [c for c in docs.columns if c not in ("text", "n_chars")]
    before = Counter(docs.select(own).collect())
    for name, stage in corpus_pipeline.STAGES[:-1]:
        got = stage(spark, docs, sf)
        assert got.schema == docs.schema, name
        assert not Counter(got.select(own).collect()) - before, name
