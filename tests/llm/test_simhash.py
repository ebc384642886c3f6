import random

import numpy as np
import pytest
import xxhash

from probagg.llm import simhash_dedup as S
from probagg.llm.components import components


def brute_fp(text, words):
    w = (text or "").encode().lower().split()
    sh = [b" ".join(w[i : i + words]) for i in range(len(w) - words + 1)] or ([b" ".join(w)] if w else [])
    h = [xxhash.xxh64_intdigest(x, 42) for x in sh]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_components(ids, fps, radius):
    root = {i: i for i in ids}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for a, x in zip(ids, fps):
        for b, y in zip(ids, fps):
            if bin(x ^ y).count("1") <= radius:
                p, q = find(a), find(b)
                root[max(p, q)] = min(p, q)
    return {i: find(i) for i in ids}


@pytest.mark.parametrize("radius", [0, 1, 2, 3])
def test_masks_cover_every_error(radius):
    pick = random.Random(radius)
    for level in S.mask_levels(radius):
        masks = [m for _, m in level]
        for _ in range(300):
            err = sum(1 << p for p in pick.sample(range(64), radius))
            assert any(not m & err for m in masks)


def test_groups_against_brute_force(spark):
    pick = random.Random(2)
    base = [" ".join(pick.choice("abcdefghij") + str(pick.randint(0, 30)) for _ in range(200)) for _ in range(12)]
    rows = [(i, base[i]) for i in range(12)]
    for i in range(12, 150):
        w = pick.choice(base).split()
        for _ in range(pick.randint(0, 2)):
            w[pick.randrange(len(w))] = "changed"
        rows.append((i, " ".join(w)))
    rows += [(200, None), (201, ""), (202, "One"), (203, "one"), (204, "a b"), (205, " a\tb "), (206, "long " * 20000)]
    df = spark.createDataFrame([(d, t, 0) for d, t in rows], "doc_id long, text string, fp int")
    for limit in (4096, 3):
        got = {r.doc_id: r for r in S.near_groups(df, 3, 2, limit).collect()}
        fps = [brute_fp(t, 3) for _, t in rows]
        assert {d: got[d].fingerprint for d, _ in rows} == {d: f"{f:016x}" for (d, _), f in zip(rows, fps)}
        assert {d: got[d].component_id for d, _ in rows} == brute_components([d for d, _ in rows], fps, 2)


def test_components_of_a_long_path(spark):
    order = list(range(300))
    random.Random(1).shuffle(order)
    edges = [(order[i], order[i + 1]) for i in range(299)] + [(1000, 1001), (5, 5)]
    got = {r.node: r.root for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {i: 0 for i in range(1, 300)} | {1001: 1000}


def test_empty(spark):
    assert S.near_groups(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    assert S.majority(np.empty(0, np.uint64), np.array([0, 0])).tolist() == [0, 0]


def kept_by_brute_force(rows, words=5):
    """ids of the texts that stay: the least one of each group that links with J >= 0.8 connect."""
    sets, rows = [], sorted(rows)
    for _, t in rows:
        w = t.split()
        sets.append({tuple(w[i : i + words]) for i in range(max(1, len(w) - words + 1))})
    root = list(range(len(rows)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i, x in enumerate(sets):
        for j in range(i):
            both = len(x & sets[j])
            if 5 * both >= 4 * (len(x) + len(sets[j]) - both):
                p, q = find(i), find(j)
                root[max(p, q)] = min(p, q)
    return sorted({rows[find(i)][0] for i in range(len(rows))})


@pytest.fixture(params=["as set", "one by one", "in parts"])
def sizes(request, monkeypatch):
    """Buckets as they are met in large tables: with all pairs listed, compared in tasks, and in several parts."""
    if request.param != "as set":
        monkeypatch.setattr(S, "FEW", 2)
    if request.param == "in parts":
        monkeypatch.setattr(S, "MEMBERS", 7)


def test_every_link_of_short_texts_is_found(spark):
    """Pairs of 50 to 100 words with J just above 0.8 and just below, each pair by itself."""
    pick = random.Random(8)
    rows = []
    for k in range(300):
        n = pick.randint(50, 100)
        w = [f"w{k}x{i}" for i in range(n)]
        v = list(w)
        cut = max(1, round((n - 4) * pick.choice([0.09, 0.11, 0.13])))  # shingles that differ on either side
        v[-1] = "new"
        for i in range(1, cut):
            v[-1 - i] = f"new{i}"
        rows += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(v))]
    got = sorted(r.doc_id for r in S.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == kept_by_brute_force(rows) and 300 < len(got) < 600


def test_links_of_a_drifting_group_are_found(spark, sizes):
    """Each text is like its neighbours only, so most buckets have a least text that is unlike the others."""
    rows = []
    for k in range(4):
        order = list(range(40))
        random.Random(k).shuffle(order)
        for i, d in enumerate(order):  # text i has words i * 4 ... of a long line of words
            if i != 20:
                rows.append((k * 100 + d, " ".join(f"k{k}w{x}" for x in range(i * 4, i * 4 + 60))))
    got = sorted(r.doc_id for r in S.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == kept_by_brute_force(rows) and len(got) == 8


def test_long_texts_near_the_limit_are_judged_exactly(spark):
    """Pairs of 700 words with J from 0.78 to 0.82: one run of words is changed, so J is (696 - c) / (696 + c)."""
    rows = []
    for k, cut in enumerate(list(range(68, 87)) * 2):
        w = [f"t{k}w{i}" for i in range(700)]
        rows += [(2 * k, " ".join(w)), (2 * k + 1, " ".join(w[: 700 - cut] + [f"new{k}x{i}" for i in range(cut)]))]
    got = sorted(r.doc_id for r in S.keep_one(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == kept_by_brute_force(rows) and 38 < len(got) < 76


def test_a_group_whose_copies_are_unlike_each_other(spark, sizes):
    """Copies of one text with many words changed: some are linked, most are not, and no bucket tells which."""
    pick = random.Random(2)
    w = [f"w{i}" for i in range(120)]
    rows = []
    for k in range(60):
        v = list(w)
        for _ in range(pick.choice([2, 3, 4])):
            v[pick.randrange(120)] = f"new{k}x{pick.randrange(9)}"
        rows.append((k, " ".join(v), "x"))
    df = spark.createDataFrame([*rows, (None, None, "x"), (61, "", "y"), (7, rows[7][1], "z")], "doc_id long, text string, s string")
    got = [r.doc_id for r in S.keep_one(df).collect()]
    want = kept_by_brute_force([r[:2] for r in rows])
    assert sorted(x for x in got if x is not None) == want and got.count(None) == 1 and 1 < len(want) < 60


def test_compared_parts_give_links_that_span(spark):
    """One link less than members for what is connected, and none within a component."""
    import pandas as pd

    sets = [np.arange(100) + k for k in range(12)] + [np.arange(100) + 1000]
    g = pd.DataFrame({"side": [0] * 7 + [1] * 6, "s": range(13), "r": range(13), "h": sets})
    assert len(S._compare(0.8)(g)) == 11 and len(S._compare(0.8)(g.assign(r=0))) == 0


def test_groups_of_repeated_rows(spark):
    rows = [(3, "a b c d"), (3, "a b c d"), (9, "A b  c d"), (None, "a b c d"), (4, None), (5, "")]
    got = sorted(str((r.doc_id, r.component_id)) for r in S.near_groups(spark.createDataFrame(rows, "doc_id long, text string")).collect())
    assert got == sorted(["(3, 3)", "(3, 3)", "(9, 3)", "(None, 3)", "(4, 4)", "(5, 4)"])


def test_keys_move_packed_and_once():
    """Of 20 texts, three pairs share keys: what is dealt takes under 16 bytes a key, and the buckets are those of plain sets."""
    import pandas as pd

    pick = random.Random(5)
    texts = [" ".join(f"w{pick.randrange(10**6)}" for _ in range(2000)) for _ in range(17)]
    texts += [" ".join([*t.split()[:1900], "new"]) for t in texts[:3]] + [texts[0], ""]
    none = np.empty(0, np.uint64)
    dealt = pd.concat(S._dealt_keys(5, 0.8, none, 3)(iter([pd.DataFrame({"text": texts})])))
    keys: dict[int, set] = {}
    for t in texts:
        h = S.shingle_set(t, 5)
        for k in S._keys(h, 0.8, none).tolist():
            keys.setdefault(k, set()).add(S.set_name(h))
    assert dealt["data"].map(len).sum() < 16 * sum(map(len, keys.values()))
    made = pd.concat([S._gathered(g) for _, g in dealt.groupby("task")])
    assert {tuple(sorted(x)) for x in made["ss"]} == {tuple(sorted(x)) for x in keys.values() if len(x) > 1}
    assert (made["parts"] == 1).all() and made["key"].is_unique


def test_near_copies_go_through_fingerprints_and_covering_tables(spark, monkeypatch):
    """The stage asks the covering tables for links, which connect what is within the radius, and then checks them exactly."""
    asked = []
    real = S.links
    monkeypatch.setattr(S, "links", lambda nodes, radius, *more: asked.append(radius) or real(nodes, radius, *more))
    pick = random.Random(3)
    base = [" ".join(f"b{k}w{i}" for i in range(3000)) for k in range(5)]
    rows = [(i, t) for i, t in enumerate(base)]
    rows += [(10 + i, t.replace(f"b{i}w{pick.randrange(3000)} ", "new ")) for i, t in enumerate(base)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert sorted(r.doc_id for r in S.keep_one(df).collect()) == [0, 1, 2, 3, 4] and asked == [2]
    prints = {d: brute_fp(t, 5) for d, t in rows}
    close = {(a, b) for a in range(5) for b in range(10, 15) if bin(prints[a] ^ prints[b]).count("1") <= 2}
    sig = spark.createDataFrame([(d, S.signed(f)) for d, f in prints.items()], "s long, fp long")
    assert close and close <= {(r.a, r.b) for r in S._print_pairs(sig, 2).collect()}
