import random

from probagg.llm import decontamination as D


def semi_global(p, t):
    row = [0] * (len(t) + 1)
    for i, c in enumerate(p, 1):
        new = [i]
        for j, x in enumerate(t, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (c != x)))
        row = new
    return min(row)


def test_bit_parallel_distance():
    pick = random.Random(7)
    for _ in range(400):
        p = "".join(pick.choice("abc ") for _ in range(pick.randint(1, 90)))
        t = "".join(pick.choice("abc ") for _ in range(pick.randint(0, 40))) + p[: pick.randint(0, 90)] + "b" * pick.randint(0, 5)
        got = D.least_distance(p, t, len(p))
        assert (got[0] if got else len(p)) == semi_global(p, t), (p, t)


def edited(text, n, pick):
    t = list(text)
    for _ in range(n):
        i = pick.randrange(len(t))
        pick.choice([lambda: t.insert(i, "z"), lambda: t.pop(i), lambda: t.__setitem__(i, "q")])()
    return "".join(t)


def test_items_against_brute_force(spark):
    pick = random.Random(8)
    word = lambda: "".join(pick.choice("aeinrst") for _ in range(pick.randint(2, 5)))
    items = [(i, " ".join(word() for _ in range(pick.randint(6, 20)))) for i in range(8)] + [(50, None), (51, " \n")]
    rows = []
    for i in range(60):
        _, text = items[pick.randrange(8)]
        body = [" ".join(word() for _ in range(pick.randint(0, 30))) for _ in range(2)]
        rows.append((i, f"{body[0]} {edited(text.upper() if i % 3 else text, pick.randint(0, 9), pick)}\n{body[1]}", 1))
    rows += [(100, None, 1), (101, "", 1), (102, "word " * 30000, 1), (103, items[2][1], 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, item_id int")
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {r.doc_id: dict(zip(r.item_ids, r.distances)) for r in D.report(docs, bench).collect()}
    for d, t, _ in rows:
        want = {}
        for i, x in items[:8] if d != 102 else []:
            x = D.normalise(x)
            n = semi_global(x, D.normalise(t or ""))
            if n <= len(x) // D.PER_EDIT:
                want[i] = n
        assert got[d] == want, (d, got[d], want)
    clean = D.decontaminate(docs, bench)
    assert clean.columns == docs.columns and {r.doc_id for r in clean.collect()} == {d for d in got if not got[d]}
    assert D.report(docs.limit(0), bench).count() == 0 and D.decontaminate(docs, bench.limit(0)).count() == len(rows)


def test_repeated_items_and_texts(spark, monkeypatch):
    """Two texts under one item_id, an item twice, rows twice; in several blocks, too."""
    first, second = "the quick brown fox jumps over", "lazy dogs sleep in the warm sun"
    bench = spark.createDataFrame([(1, first), (1, second), (1, first), (2, second)], "item_id long, text string")
    docs = spark.createDataFrame([(5, f"so {first} it"), (5, f"so {first} it"), (6, f"then {second}"), (None, second)], "doc_id long, text string")
    for block in (4 << 20, 16):
        monkeypatch.setattr(D, "BLOCK_BYTES", block)
        got = sorted(str((r.doc_id, r.item_ids, r.distances)) for r in D.report(docs, bench).collect())
        assert got == sorted(["(5, [1], [0])", "(5, [1], [0])", "(6, [1, 2], [0, 0])", "(None, [1, 2], [0, 0])"])
