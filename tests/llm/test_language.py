import itertools

import duckdb
import numpy as np
import pytest

from probagg.llm import language_crf as L


def brute(scores, move, start):
    n, k = scores.shape
    out = np.zeros((n, k))
    for path in itertools.product(range(k), repeat=n):
        s = start[path[0]] + sum(scores[i, x] for i, x in enumerate(path)) + sum(move[a, b] for a, b in zip(path, path[1:]))
        for i, x in enumerate(path):
            out[i, x] += np.exp(s)
    return out / out.sum(axis=1, keepdims=True)


@pytest.mark.parametrize("block", [2, 3, 64])
def test_posteriors_against_all_paths(monkeypatch, block):
    monkeypatch.setattr(L, "BLOCK", block)
    pick = np.random.default_rng(block)
    lengths = np.array([1, 7, 2, 3, 5, 6])
    scores, move, start = pick.normal(size=(lengths.sum(), 3)), pick.normal(size=(3, 3)), pick.normal(size=3)
    got, at = L.posteriors(scores, lengths, move, start), 0
    for n in lengths:
        assert np.allclose(got[at : at + n], brute(scores[at : at + n], move, start), atol=1e-9)
        at += n


def test_training_marginals_and_moves():
    pick = np.random.default_rng(1)
    scores, move, start = pick.normal(size=(1, 5, 2)), pick.normal(size=(2, 2)), pick.normal(size=2)
    marginal, moves = L._expected_moves(scores, move, start)
    assert np.allclose(marginal[0], brute(scores[0], move, start)) and np.isclose(moves.sum(), 4)


def test_held_out_accuracy_and_edges(spark):
    path = "/root/testdata/sf0.01/documents.parquet"
    docs = spark.read.parquet(path).select("doc_id", "text", "lang")
    extra = spark.createDataFrame([(10**6, None, None), (10**6 + 1, " 12 ?! \n", "en"), (10**6 + 2, "", None)], "doc_id long, text string, lang string")
    docs = docs.unionByName(extra)
    model = L.train(L.training_sample(docs.filter("pmod(crc32(cast(cast(doc_id as string) as binary)), 4) <> 2"), "text", "lang"))
    got = {r.doc_id: r for r in L.predict(docs, model).collect()}
    assert all(got[10**6 + i].lang_pred == "und" and got[10**6 + i].score == 0 for i in range(3))
    truth = duckdb.sql(f"SELECT doc_id, lang FROM '{path}'").fetchall()
    held = [(d, x) for d, x in truth if got[d].held_out]
    assert len(held) > 150 and np.mean([got[d].lang_pred == x for d, x in held]) > 0.95
    assert L.predict(docs.limit(0), model).count() == 0
    assert {r.lang_pred for r in L.predict(extra, None).collect()} == {"und"}


def test_code_switched_text():
    path = "/root/testdata/sf0.01/documents.parquet"
    rows = duckdb.sql(f"SELECT lang, text FROM '{path}' WHERE len(text) > 500 ORDER BY doc_id").fetchall()
    model = L.train([(x, [w.lower() for w in L.WORDS(t)][:200]) for x, t in rows[:300]])
    a = next(t for x, t in rows[300:] if x == "de").lower()
    b = next(t for x, t in rows[300:] if x == "fr").lower()
    words = [*L.WORDS(a)[:40], *L.WORDS(b)[:40]]
    got = L.posteriors(model.word_scores(words).astype(float), np.array([80]), model.transitions, model.start).argmax(axis=1)
    want = np.repeat([model.labels.index("de"), model.labels.index("fr")], 40)
    assert (got == want).mean() > 0.85


def test_whole_texts_are_learned_from(spark):
    """A language whose words come late in its texts, and rows that come twice."""
    tail = {"aa": "mumo lumo numo " * 30, "bb": "kiri tiri siri " * 30}
    rows = [(i, "12 34 " * 300 + tail[x], x) for i, x in enumerate(["aa", "bb"] * 12)]
    docs = spark.createDataFrame(rows + rows[:2] + [(None, "kiri siri", None)], "doc_id long, text string, lang string")
    sample = L.training_sample(docs, "text", "lang")
    assert max(len(w) for _, w in sample) == 90
    got = L.predict(docs, L.train(sample)).collect()
    assert len(got) == 27 and all(r.lang_pred == ("aa" if r.doc_id % 2 == 0 else "bb") for r in got if r.doc_id is not None)
    assert [r.lang_pred for r in got if r.doc_id is None] == ["bb"]
