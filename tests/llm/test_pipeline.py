"""The five stages, each on what the one before kept."""

from collections import defaultdict

import numpy as np
import test_operators as brute
from tokenizers import Tokenizer

import corpus_pipeline
from tallspan.llm import packing, toxicity
from tallspan.storage import written


def cut(text, items):
    """The text without the words in benchmark windows, and what stands between neighbouring ones."""
    _, hit, _ = brute.brute_hits(text, items)
    places = [m.span() for m in brute.ALNUM.finditer(text.translate(brute.LOW))]
    out, at, k = [], 0, 0
    while k < len(places):
        if k in hit:
            last = k
            while last + 1 in hit:
                last += 1
            out.append(text[at : places[k][0]])
            at, k = places[last][1], last
        k += 1
    return "".join([*out, text[at:]])


def test_run_equals_brute_force(spark, sf):
    """The tokens of run()'s pieces, document by document, against all stages in plain Python."""
    texts = {r.doc_id: r.text or "" for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    scorer = toxicity.Scorer(toxicity.fitted(spark, sf))
    texts = {i: t for i, t in texts.items() if scorer.score(t)[0] < toxicity.TOXIC}
    groups = brute.brute_groups(list(texts.items()), corpus_pipeline.NEAR_PERCENT)
    texts = {i: t for i, t in texts.items() if groups[i] == i}
    gone = {i: (n, kept) for i, _, n, kept in brute.brute_removed(list(texts.items()))}
    texts = {i: gone[i][1] if gone[i][0] else t for i, t in texts.items() if not gone[i][0] or gone[i][1]}
    texts = {i: cut(t, items) for i, t in texts.items()}
    whole = Tokenizer.from_file(packing.tokenizer_path())
    want = {i: [*whole.encode(t, add_special_tokens=False).ids, packing.END_ID] for i, t in texts.items()}
    pieces = defaultdict(list)
    for r in corpus_pipeline.run(spark, sf).collect():
        pieces[r.doc_id].append((r.start, np.frombuffer(r.ids, "<u4").tolist()))
    got = {i: [x for _, own in sorted(p) for x in own] for i, p in pieces.items()}
    assert got == want and any(n for n, _ in gone.values()) and len(set(groups.values())) < len(groups)


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    kept = docs.count()
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = written(stage(spark, docs, sf), name)
        assert docs.columns == columns
        assert 0 < docs.count() <= kept
        kept = docs.count()
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r.doc_id for r in pieces.collect()} == {r.doc_id for r in docs.collect()}
    assert corpus_pipeline.query(spark, sf).count() == pieces.count()


def test_odd_rows(spark, docs, empty, sf):
    for start in (docs, empty):
        d = start
        for _, stage in corpus_pipeline.STAGES[:-1]:
            d = stage(spark, d, sf)
        assert d.columns == start.columns
        corpus_pipeline.STAGES[-1][1](spark, d, sf).count()
