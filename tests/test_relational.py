import random

import brute_match as bm
from pyspark.sql import functions as F

from kdiff.functions import sql as fs
from kdiff.functions.alphabet import fold4, fold27, reverse_complement
from kdiff.operators import fuzzy, relational
from kdiff.operators.kernels import edit_distance
from kdiff.plans import cost


def corpus(spark, rows):
    return spark.createDataFrame(rows, "doc_id long, seq string")


def test_suffix_array_transform_and_ranks_example(spark):
    order = relational.suffix_array(corpus(spark, [(1, "gtataca"), (2, "aaaa"), (3, None), (4, "")]))
    rows = sorted(map(tuple, order.collect()))
    assert [r[2] - 1 for r in rows if r[0] == 1] == [7, 6, 4, 2, 5, 0, 3, 1]
    assert [r[2] for r in rows if r[0] == 2] == [5, 4, 3, 2, 1]
    column = relational.transformed(order)
    text = "".join(r.ch or "$" for r in column.where("doc_id = 1").orderBy("row").collect())
    assert text == "actta$ag"
    assert [r.occurrence for r in relational.rank_pairs(column).where("doc_id = 1").orderBy("row").collect()] == [1, 1, 1, 2, 2, 1, 3, 1]
    firsts = {r.ch: (r.before, r["count"]) for r in relational.first_column(column).where("doc_id = 1").collect()}
    assert firsts == {"a": (1, 3), "c": (4, 1), "g": (5, 1), "t": (6, 2)}


def test_relational_tree_search(spark):
    rng = random.Random(4)
    docs = [(i, "".join(rng.choice("acgt") for _ in range(40))) for i in range(5)]
    xs = [(1, "acgta"), (2, docs[2][1][5:11])]
    got = {tuple(r) for r in relational.tree_search(corpus(spark, docs), spark.createDataFrame(xs, "pattern_id long, x string"), 1).collect()}
    assert got == {(d, p, *h) for d, s in docs for p, x in xs for h in bm.minimal(s, x, 1)}


def test_no_python_in_the_relational_plan(spark, capsys):
    order = relational.suffix_array(corpus(spark, [(1, "gtataca")]))
    relational.rank_table(relational.transformed(order)).explain()
    assert "Python" not in capsys.readouterr().out


def test_recursive_sql(spark):
    rows = relational.exact_counts_sql(spark, corpus(spark, [(1, "tatata"), (2, "gtataca")]), spark.createDataFrame([(7, "tata"), (8, "x")], "pattern_id long, x string")).collect()
    assert sorted(map(tuple, rows)) == [(1, 7, 2), (2, 7, 1)]


def test_recursive_sql_has_no_limit_of_rows(spark):
    key = "spark.sql.cteRecursionRowLimit"
    before = spark.conf.get(key)
    spark.conf.set(key, "50")
    try:
        docs = corpus(spark, [(i, "gtataca") for i in range(100)])
        rows = relational.exact_counts_sql(spark, docs, spark.createDataFrame([(7, "ta")], "pattern_id long, x string")).collect()
        assert sorted(map(tuple, rows)) == [(i, 7, 2) for i in range(100)]
    finally:
        spark.conf.set(key, before)


def test_distances(spark):
    rng = random.Random(2)
    pairs = [("".join(rng.choice("abé") for _ in range(rng.randrange(8))), "".join(rng.choice("abé") for _ in range(rng.randrange(8)))) for _ in range(60)]
    df = spark.createDataFrame([*pairs, ("bpdqegh", "bcdefgh"), (None, "a")], "a string, b string")
    fs.register(spark)
    rows = df.select("a", "b", fs.weighted_distance(F.col("a"), F.col("b")).alias("w"), F.expr("kdiff_distance(a, b, 2)").alias("d"), F.expr("kdiff_align(a, b)").alias("ops"), fs.within(F.col("a"), F.col("b"), 2).alias("near")).collect()
    for r in rows:
        if r.a is None:
            assert r.d is None and r.ops is None
            continue
        true = bm.distance(r.a, r.b)
        assert r.w == true and r.d == (true if true <= 2 else -1) and r.near == (true <= 2)
        assert sum(o.op != "match" for o in r.ops) == true
    heavy = df.where("a = 'bpdqegh'").select(fs.weighted_distance(F.col("a"), F.col("b"), 5, 1, 1).alias("w")).first()
    assert heavy.w == edit_distance("bpdqegh", "bcdefgh", 5, 1, 1) == 4


def test_table_function(spark):
    fs.register(spark)
    rows = spark.sql("SELECT h.* FROM VALUES ('acatatg'), (''), (CAST(NULL AS STRING)) t(s), LATERAL kdiff_search(t.s, 'gcaca', 2) h").collect()
    assert {tuple(r) for r in rows} == bm.minimal("acatatg", "gcaca", 2)


def test_foldings(spark):
    row = spark.createDataFrame([("Été: Zoo-b C",)], "t string").select(fold27(F.col("t")).alias("a"), fold4(F.col("t")).alias("b"), reverse_complement(F.lit("aacg")).alias("c")).first()
    assert row.a == "t zoob c" and len(row.b) == len(row.a) and set(row.b) <= set("acgt") and row.c == "cgtt"


def test_fuzzy_join(spark):
    rng = random.Random(5)
    a = sorted({"".join(rng.choice("abc") for _ in range(rng.randrange(1, 9))) for _ in range(60)})
    b = sorted({"".join(rng.choice("abc") for _ in range(rng.randrange(1, 9))) for _ in range(60)})
    for k in (1, 2):
        got = {tuple(r) for r in fuzzy.fuzzy_join(spark.createDataFrame([(x,) for x in [*a, None]], "name string"), spark.createDataFrame([(x,) for x in b], "match string"), k).collect()}
        assert got == {(x, y, d) for x in a for y in b if (d := bm.distance(x, y)) <= k}


def test_overlaps(spark):
    rng = random.Random(6)
    rows = lambda n: [(rng.randrange(3), i, s := rng.randrange(1, 200), s + rng.randrange(0, 90)) for i in range(n)]
    a, b = rows(40), rows(40)
    frame = lambda r: spark.createDataFrame(r, "doc_id long, pattern_id long, start long, end long")
    got = sorted((r.doc_id, r.pattern_id_a, r.pattern_id_b) for r in fuzzy.overlaps(frame(a), frame(b), 16).collect())
    assert got == sorted((d, i, j) for d, i, s, e in a for d2, j, s2, e2 in b if d == d2 and max(s, s2) <= min(e, e2))


def test_cost_model(spark):
    assert cost.gamma(1, 1, 4) == 8 and cost.gamma(0, 2, 4) == 0 and cost.gamma(9, 0, 4) == 1 and cost.gamma(1, 3, 4) == 7 * 16
    for m in range(1, 30):
        for k in range(1, 8):
            assert cost.gamma(m, k, 4) <= 4.0 ** (m + k)
    rows = cost.cost_model(spark, (1, 2), 20, 4, 2).collect()
    assert rows[1].node_bound == 256 and rows[1].pieces_bound == 16 and rows[0].leaf_bound > 0
