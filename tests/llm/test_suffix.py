import hashlib
import random

import pytest

from probagg.llm import suffix_dedup as S


def brute(rows, least):
    first: dict[bytes, int] = {}
    for d, t in rows:
        b = (t or "").encode()
        for p in range(len(b) - least + 1):
            s = b[p : p + least]
            first[s] = min(d, first.get(s, d))
    out = []
    for d, t in rows:
        b = (t or "").encode()
        gone = [False] * len(b)
        for p in range(len(b) - least + 1):
            if first[b[p : p + least]] < d:
                gone[p : p + least] = [True] * least
        kept = bytes(x for x, g in zip(b, gone) if not g)
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        out.append((d, len(b), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    return sorted(out)


def test_repeats_of_a_few_strings():
    pick = random.Random(3)
    for _ in range(60):
        strings = [bytes(pick.choice(b"ab") for _ in range(pick.randint(0, 14))) for _ in range(pick.randint(1, 4))]
        least = pick.randint(1, 4)
        where: dict[bytes, list] = {}
        for i, s in enumerate(strings):
            for p in range(len(s)):
                for q in range(p + least, len(s) + 1):
                    where.setdefault(s[p:q], []).append((i, p))
        want = {}
        for s, at in where.items():
            left = {strings[i][p - 1 : p] or (i, p) for i, p in at}
            right = {strings[i][p + len(s) : p + len(s) + 1] or (i, p) for i, p in at}
            starts = any(not p for _, p in at)
            if len(at) > 1 and (len(left) > 1 or starts) and len(right) > 1:
                want[s] = sorted(at)
        assert dict(S.repeats(strings, least)) == want


@pytest.mark.parametrize("small", [True, False])
def test_removed_bytes_against_brute_force(spark, monkeypatch, small):
    if small:
        monkeypatch.setattr(S, "BUCKET_BYTES", 3000)
        monkeypatch.setattr(S, "SHARD_BYTES", 2000)
    pick = random.Random(6)
    word = lambda: "".join(pick.choice("abcdé") for _ in range(pick.randint(1, 6)))
    passages = [" ".join(word() for _ in range(pick.randint(5, 60))) for _ in range(8)]
    rows = []
    for i in range(120):
        parts = [pick.choice(passages) if pick.random() < 0.5 else " ".join(word() for _ in range(pick.randint(0, 30))) for _ in range(pick.randint(0, 5))]
        t = pick.choice([" ", "\n"]).join(parts)
        if pick.random() < 0.3:
            t = t[pick.randint(0, 20) :]
        rows.append((i, t))
    rows += [(200, None), (201, ""), (202, "x" * 500), (203, "x" * 60 + "y"), (204, rows[3][1]), (204, rows[5][1]), (205, "ab" * 9000), (206, "ba" * 40)]
    df = spark.createDataFrame([(d, t, 0) for d, t in rows], "doc_id long, text string, n_bytes int").repartition(6)
    got = S.dedup_suffixes(df, texts_too=True)
    made = got.collect()
    assert sorted(tuple(r)[:5] for r in made) == brute(rows, 50)
    assert all(hashlib.sha256(r.kept).hexdigest() == r.kept_sha256 for r in made)


def test_empty(spark):
    assert S.dedup_suffixes(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_texts_of_a_shard_may_arrive_in_any_order(monkeypatch):
    """The passes over a shard match windows by their hashes, and a block's end cuts windows."""
    import pandas as pd

    from probagg.llm.common import pack_texts

    monkeypatch.setattr(S.Windows, "BLOCK", 64)
    pick = random.Random(1)
    text = lambda n: "".join(pick.choice("abcdefgh ") for _ in range(n))
    passages = [text(pick.randint(60, 200)) for _ in range(6)]
    rows = [(i // 2, text(pick.randint(0, 90)) + pick.choice(passages) + text(pick.randint(0, 90))) for i in range(40)]
    df = pd.DataFrame([(d, 0, t) for d, t in rows], columns=["doc_id", "shard", "text"])
    hashes = pd.concat(S._hashes(50, 1)(iter([df])))
    for seed in range(5):
        first, second = (pd.concat(pack_texts(iter([df.sample(frac=1, random_state=s)]))) for s in (seed, seed + 100))
        covers = S._covers(50)(S._candidates(50, 1)(first, S._repeated(hashes)))
        got = S._remove(50, False, 1)(second, covers)
        assert sorted(map(tuple, got.values.tolist())) == brute(rows, 50)


def test_the_least_doc_id_and_bytes_that_are_no_text(spark):
    passage = "".join(chr(97 + i * i % 23) for i in range(80))
    rows = [(-(1 << 63), passage + "x"), (5, "y" + passage), (None, "z" + passage[:60])]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_bytes, r.n_removed) for r in S.dedup_suffixes(df).collect()}
    assert got == {-(1 << 63): (81, 0), 5: (81, 80), None: (61, 0)}
    bad = spark.sql(f"SELECT id AS doc_id, concat(CAST(X'FFFE' AS STRING), '{passage}') AS text FROM range(2)")
    assert {r.doc_id: (r.n_bytes, r.n_removed) for r in S.dedup_suffixes(bad).collect()} == {0: (82, 0), 1: (82, 82)}
