"""Findings of round 2: queries against their own SQL, and plans whose size must not grow with the wrong thing."""

import random

import pytest


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def by_sql(sql, d):
    import duckdb

    con = duckdb.connect()
    for p in d.glob("*.parquet"):
        con.execute(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    return con.execute(sql)


@pytest.fixture
def brands(tmp_path):
    """Seventy orders of four brands in one order each, so that sets of four pass; a fifth brand stands alone."""
    import duckdb

    con = duckdb.connect()
    con.execute(f"COPY (SELECT i AS l_orderkey, j AS l_partkey FROM range(70) a(i), range(4) b(j) UNION ALL SELECT 100 + i, 4 FROM range(65) c(i)) TO '{tmp_path}/lineitem.parquet'")
    con.execute(f"COPY (SELECT i AS p_partkey, 'Brand#' || i AS p_brand FROM range(5) a(i)) TO '{tmp_path}/part.parquet'")
    return tmp_path


def same(spark, name, d):
    from patternmine import workloads

    got = workloads.QUERIES[name](spark, str(d))
    want = by_sql(workloads.ORACLES[name], d)
    names = [x[0] for x in want.description]
    assert got.columns == names
    key = lambda r: tuple((x is None, x) for x in r)
    rest = want.fetchall()
    assert rest and sorted((tuple(r) for r in got.collect()), key=key) == sorted(rest, key=key)


@pytest.mark.parametrize("name", ["w3_brand_levels", "w13_maximal_brands", "w4_rules_brand_sets"])
def test_brand_sets_agree_with_sql_where_larger_sets_pass(spark, brands, name):
    same(spark, name, brands)


def test_try_each_has_no_limit(spark):
    from patternmine import Catalog, mine
    from patternmine.conditions import CountAtLeast
    from patternmine.model import Param, Var, match, pattern
    from patternmine.operators.baselines import try_each

    cat = Catalog(spark)
    cat.register("exhibits", spark.range(12_000).selectExpr("id % 4000 AS p", "id % 3000 AS s"))
    q = pattern(Var("p"), [match("exhibits", Var("p"), Param("s"))], CountAtLeast(2))
    found = rows(try_each(q, cat))
    assert len(found) == 3000 and found == rows(mine(q, cat, "single").select("p_s"))


def test_a_negated_view_is_asked_for_the_rows_at_hand_only(spark):
    from patternmine import Catalog, mine
    from patternmine.model import branch, match, var
    from patternmine.operators.shapes import side_effect_query
    from patternmine.plans.adaptive import run_adaptive

    rnd = random.Random(3)
    cat = Catalog(spark)
    data = {"exhibits": {(rnd.randrange(30), rnd.randrange(40)) for _ in range(300)}, "treatments": {(rnd.randrange(30), rnd.randrange(4)) for _ in range(90)}}
    data["diseases"] = {(p, rnd.randrange(5)) for p in range(30) for _ in range(2)}
    for name, pairs in data.items():
        cat.register(name, spark.createDataFrame(sorted(pairs), "a long, b long"))
    cat.register("causes", spark.createDataFrame([(s % 5, s) for s in range(40)], "d long, s long"), key=["s"])
    p, d, s = var("p d s")
    cat.define_view("explained", branch((p, s), [match("diseases", p, d), match("causes", d, s)]))
    explained = {(x, y) for x, k in data["diseases"] for y in range(40) if y % 5 == k}
    want = {}
    for x, y in data["exhibits"] - explained:
        for a, m in data["treatments"]:
            if a == x:
                want[y, m] = want.get((y, m), 0) + 1
    q = side_effect_query(3, view="explained")
    got = mine(q, cat, "single")
    expect = sorted((*k, n) for k, n in want.items() if n >= 3)
    assert expect and rows(got) == expect == rows(run_adaptive(q, cat)[0])
    # the view begins with the exhibited pairs: they are read a second time, on the right of the anti-join
    assert got._jdf.queryExecution().optimizedPlan().toString().count("LogicalRDD") == 5


def test_public_miner_has_a_part_for_so_many_items(spark, monkeypatch):
    from patternmine.operators import baselines

    monkeypatch.setattr(baselines, "FP_PART", 10)
    asked, miner = [], baselines.FPGrowth
    monkeypatch.setattr(baselines, "FPGrowth", lambda **how: asked.append(how["numPartitions"]) or miner(**how))
    df = spark.range(40).selectExpr("id", "explode(array(1, 2, 3)) AS item").selectExpr("id AS basket", "item")
    found = baselines.fp_itemsets(df.coalesce(1), 20)
    assert rows(found.selectExpr("items[0]", "items[1]", "support")) == [(1, 2, 40), (1, 3, 40), (2, 3, 40)]
    assert asked == [12]


def test_block_tables_are_not_broadcast_by_the_size_of_their_source(spark):
    from patternmine.llm import simhash

    rng = random.Random(5)
    prints = [tuple(rng.getrandbits(32) for _ in range(4)) for _ in range(400)]
    prints += [(a ^ (1 << i % 32), b ^ (3 << i % 29), c, d ^ (7 << i % 13)) for i, (a, b, c, d) in enumerate(prints[:60])]
    every = spark.createDataFrame([(i, *p) for i, p in enumerate(prints)], "doc_id long, p0 long, p1 long, p2 long, p3 long")
    apart = lambda x, y: sum((a ^ b).bit_count() for a, b in zip(x, y, strict=True))
    before = spark.conf.get("spark.sql.maxBroadcastTableSize")
    spark.conf.set("spark.sql.maxBroadcastTableSize", "1m")  # no table for a join on several columns is as small
    try:
        got = rows(simhash.near_fingerprints(every, every, 12))
    finally:
        spark.conf.set("spark.sql.maxBroadcastTableSize", before)
    want = [(*x, *y, apart(x, y)) for x in prints for y in prints if apart(x, y) <= 12]
    assert got == sorted(want) and len(want) > len(prints)
    assert dict(rows(simhash.near_counts(every, 12, 1))) == {i: sum(apart(x, y) <= 12 for y in prints) - 1 for i, x in enumerate(prints)}
