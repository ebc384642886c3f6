import random

import corpus_pipeline
from probagg.llm import decontamination, piece_encoding, simhash_dedup
from test_native import brute_lines

WORDS = [f"{a}{b}{c}" for a in "bcdfgl" for b in "aeiou" for c in "nrstmk"]


def brute_quality(rows):
    out = []
    for r in rows:
        w = (r[1] or "").split()
        three = [tuple(w[i : i + 3]) for i in range(len(w) - 2)]
        inside = {i + j for i, x in enumerate(three) if three.count(x) > 1 for j in range(3)}
        if len(w) >= 50 and 2 * len(inside) <= len(w):
            out.append(r)
    return out


def shingles(text, n=5):
    w = (text or "").lower().split()
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()


def brute_near(rows):
    sets, kept = [shingles(r[1]) for r in rows], []
    group = list(range(len(rows)))
    for i in range(len(rows)):
        for j in range(i):
            both = sets[i] | sets[j]
            if not both or len(sets[i] & sets[j]) >= 0.8 * len(both):
                a, b = group[i], group[j]
                group = [min(a, b) if g in (a, b) else g for g in group]
    for i, r in enumerate(rows):
        if all(not (group[j] == group[i] and rows[j][0] < r[0]) for j in range(len(rows))):
            kept.append(r)
    return kept


def test_pipeline_against_brute_force(spark, tmp_path):
    pick = random.Random(12)
    text = lambda n: "\n".join(" ".join(pick.choice(WORDS) + pick.choice(WORDS) for _ in range(10)) for _ in range(n // 10))
    items = [(i, " ".join(pick.choice(WORDS) + pick.choice(WORDS) for _ in range(25))) for i in range(5)]
    rows = [(i, text(pick.randint(60, 300)), "en", f"s{i % 3}", 0) for i in range(40)]
    for i in range(40, 70):  # exact and near copies
        w = rows[pick.randrange(40)][1].split(" ")
        if i % 2:
            w[pick.randrange(len(w))] = "changed"
        rows.append((i, " ".join(w), "en", "s1", 0))
    shared = text(40)
    rows += [(70 + i, f"{text(60)}\n{shared}\n{text(60)}", "en", "s2", 0) for i in range(6)]
    rows += [(80 + i, f"{text(80)}\n{items[i][1].upper()}\n{text(70)}", "en", "s0", 0) for i in range(5)]
    rows += [(90, "too short", "en", "s0", 0), (91, None, None, None, None), (92, "a b c " * 60, "en", "s0", 0), (93, "", "en", "s0", 0)]
    spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(4).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(items, "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")

    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    want = brute_quality(rows)
    got = corpus_pipeline.quality(spark, docs, str(tmp_path))
    assert sorted(r.doc_id for r in got.collect()) == [r[0] for r in want] and got.columns == docs.columns
    cut = brute_lines([r[:2] for r in want])
    want = [(d, cut[d]) for d, *_ in want]
    want = brute_near(want)
    found = decontamination.Matcher(tuple(items))
    want = {d: t for d, t in want if not found(t)}
    lib = piece_encoding.pieces(__import__("probagg._tokenizer_assets", fromlist=["path"]).path("piece_bpe_32k.model")).lib
    made = {r.doc_id: list(r.piece_ids) for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}
    assert made == {d: lib.encode(t) for d, t in want.items()}
    assert not {80, 81, 82, 83, 84} & set(made) and len(made) >= 40


def test_one_of_each_group_stays(spark):
    pick = random.Random(4)
    long = [" ".join(pick.choice(WORDS) + pick.choice(WORDS) for _ in range(400)) for _ in range(20)]
    rows = []
    for i, t in enumerate(long):
        for k in range(6):
            w = t.split()
            for _ in range(k):
                w[pick.randrange(400)] = f"new{i}{k}"
            rows.append((i * 10 + k, " ".join(w), 1))
    rows += [(1000, None, 1), (1001, "", 1), (1002, "one two", 1), (1003, "One  two", 1), (0, rows[0][1], 1), (None, "lonely text", 1)]
    df = spark.createDataFrame(rows, "doc_id long, text string, c int")
    got = simhash_dedup.keep_one(df)
    assert got.columns == df.columns
    ids = sorted(str(r.doc_id) for r in got.collect())
    assert ids == sorted([str(i * 10) for i in range(20)] + ["1000", "1002", "None"])
    assert simhash_dedup.keep_one(df.limit(0)).count() == 0


def test_boilerplate_lines_go_from_kept_texts(spark):
    own = lambda i, k: " ".join(f"w{i}x{k}x{j}" for j in range(30))
    rows = [(i, f"{own(i, 0)}\n\n  Read  MORE\tabout us \n{own(i, 1)}\nread more about us", "en", "a" if i < 30 else "b", 7) for i in range(45)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars int")
    got = corpus_pipeline.quality(spark, docs, "")
    assert got.dtypes == docs.dtypes
    want = {i: f"{own(i, 0)}\n\n{own(i, 1)}" if i < 30 else rows[i][1] for i in range(45)}  # 15 texts are too few on b
    got = got.collect()
    assert {r.doc_id: r.text for r in got} == want and len(got) == 45
    assert all(r.n_chars == len(r.text) for r in got)


def test_stages_on_odd_tables(spark, tmp_path):
    """No rows, nulls in every column, repeated rows and a further column that every operator uses a name of."""
    schema = "doc_id long, text string, lang string, source string, n_chars long, row int"
    words = " ".join(f"word{i}" for i in range(80))
    rows = [(1, words, "en", "s", 3, 1), (1, words, "en", "s", 3, 1), (None, words + " more", None, None, None, None), (2, None, None, None, None, None), (3, "", "en", "s", 0, 1), (4, " \n ", "en", "s", 0, 1)]
    spark.createDataFrame([(1, "an item that is nowhere"), (None, None)], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    some = spark.createDataFrame(rows, schema)
    want = {"quality": 3, "lines": 6, "near_copies": 2, "benchmark": 6, "pieces": 6}
    for _, stage in corpus_pipeline.STAGES:
        out = stage(spark, some, str(tmp_path))
        assert out.count() == want[stage.__name__], stage
        assert stage is corpus_pipeline.pieces or out.columns == some.columns
        assert stage(spark, some.limit(0), str(tmp_path)).count() == 0
