"""Joins without all pairs, and tables that are written once."""

import random
from collections import Counter

import pytest
from fedgraph import storage
from fedgraph.operators.containment import contains_join
from fedgraph.operators.tiles import tiled_join
from fedgraph.plans import engine
from fedgraph.plans.algebra import Expr
from pyspark.sql import functions as F


@pytest.mark.parametrize(("nested", "few"), [(1_000, 100_000), (0, 100_000), (0, 0)])
def test_contained_texts(spark, nested, few):
    rng = random.Random(2)
    texts = ["".join(rng.choices("ab", k=rng.randrange(60))) for _ in range(40)] + [None, "", "é" * 50]
    needles = ["".join(rng.choices("ab", k=n)) for n in (1, 2, 3, 5, 8, 13)] + [texts[0], texts[5][3:], None, "", "é" * 41, "é", texts[0]]
    left = spark.createDataFrame(list(enumerate(texts)), "i long, t string")
    right = spark.createDataFrame(list(enumerate(needles)), "j long, x string")
    got = sorted((r.i, r.j) for r in contains_join(left, "t", right, "x", few=few, nested=nested).collect())
    assert got == sorted((i, j) for i, t in enumerate(texts) for j, x in enumerate(needles) if t is not None and x is not None and x in t)
    assert contains_join(left, "t", right.where("false"), "x", nested=nested).count() == 0
    assert contains_join(left.where("false"), "t", right, "x", nested=nested).count() == 0


def test_written_once(spark):
    made = []
    make = lambda: made.append(1) or spark.range(5)
    one, two = (storage.once(spark, "some key", "numbers", make) for _ in range(2))
    assert len(made) == 1 and one.inputFiles() == two.inputFiles() and two.count() == 5
    storage.forget(spark, "some key")
    assert storage.once(spark, "some key", "numbers", make).count() == 5 and len(made) == 2


@pytest.mark.parametrize(("a", "b"), [(["i", "z", "t"], ["k", "j"]), (["i", "z"], ["k"]), (["z"], ["j", "k"])])
def test_tiles(spark, a, b):
    rng = random.Random(1)
    left = [(i, rng.choice([1, 1, 1, 2, 3, None]), rng.choice("ab")) for i in range(60)] + [(7, 1, "a")] * 30 + [(None, 1, None)] * 3
    right = [(rng.choice([1, 2, 2, 4, None]), j % 9 if j % 3 else None) for j in range(80)]
    left, right = spark.createDataFrame(left, "i long, z int, t string").select(*a), spark.createDataFrame(right, "k int, j long").select(*b)
    want = Counter((*x, *y) for x in left.collect() for y in right.collect() if x.z is not None and x.z == y.k)
    got, plain = (tiled_join(left, "z", right, "k", fan=1, least=n, run=3, short=2, long=7, task=100) for n in (0, 1 << 24))
    assert Counter(map(tuple, got.collect())) == Counter(map(tuple, plain.collect())) == want
    assert got.schema == plain.schema and "__left" in got._jdf.queryExecution().toString() and "__left" not in plain._jdf.queryExecution().toString()
    assert tiled_join(left.where("false"), "z", right, "k", least=0).count() == 0


def test_tiles_are_small_as_a_file(spark, tmp_path):
    """A join by few keys takes far less room than its rows, and no row is missing."""
    left = spark.range(6_000).select(F.col("id").alias("p"), (F.col("id") % 2).alias("z"))
    right = spark.range(6_000).select((F.col("id") % 2).alias("k"), (F.xxhash64("id") % 1_000_000_007).alias("e"))
    same_key = Expr("=", (Expr("var", ("z",)), Expr("var", ("k",))))
    engine.connect(left, {"p", "z"}, right, {"k", "e"}, [same_key]).select("p", "e").write.parquet(f"{tmp_path}/tiles")
    found = spark.read.parquet(f"{tmp_path}/tiles").agg(F.count("*"), F.sum(F.xxhash64("p", "e").cast("decimal(38,0)"))).first()
    assert found == left.join(right, F.col("z") == F.col("k")).agg(F.count("*"), F.sum(F.xxhash64("p", "e").cast("decimal(38,0)"))).first()
    assert found[0] == 18_000_000 and sum(p.stat().st_size for p in tmp_path.rglob("*.parquet")) < 18_000_000 * 0.4
