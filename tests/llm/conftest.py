import random

import pytest

#: Rows with every odd case: nulls, empty texts, repeated rows, long texts, ties, passages, copies.
#: The last columns have the names that the operators use for their own.
OWN = ["_doc", "_id", "_names", "_kept", "_n_words", "_n_removed", "_score", "_drop", "gone", "found", "id", "row", "key", "names", "ids", "spans"]
SCHEMA = ", ".join(["doc_id long, text string, lang string, source string, n_chars int, kept string, label long, score double, words string", *(f"{c} string" for c in OWN)])


def make_docs():
    r = random.Random(5)
    vocab = ["".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(1, 7))) for _ in range(400)]
    para = lambda n: " ".join(r.choice(vocab) for _ in range(n))
    shared, long = para(60), para(30)
    out = []
    base = para(200).split()
    for i in range(60):
        words = base.copy()
        for _ in range(i % 9):
            words[r.randrange(len(words))] = r.choice(vocab)
        out.append(" ".join(words))
    out += [para(n) for n in (1, 2, 4, 5, 6, 12, 13, 14, 40)]
    out += [f"{para(20)}\n{shared}\t{para(20)}" for _ in range(12)]
    out += [f"{long} {para(5)}", f"{para(9)}  {long}", "ha " * 40, "ha " * 25, "", "   ", None, "x" * 5000, para(6000)]
    out += ["Released under the MIT License. CC BY-NC 4.0", "GNU  General-Public License and gnu general public license", "İstanbul É漢字 🙂 mit License", "Ünï apache licenſe"]
    out += [out[3], out[3], out[70]]
    rows = [(i * 3 - 30, t, None if i % 7 == 0 else "en", "hot" if i % 3 else None, len(t or ""), "k", i, 0.5, "w") for i, t in enumerate(out)]
    rows += [rows[5], rows[5], (rows[1][0], out[61], *rows[1][2:]), (rows[61][0], out[75], *rows[61][2:]), (None, out[4], None, None, None, None, None, None, None)]
    return [(*r, *(f"{c} {r[0]}" for c in OWN)) for r in rows]


@pytest.fixture(scope="session")
def docs(spark):
    return spark.createDataFrame(make_docs(), SCHEMA).repartition(5)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)
