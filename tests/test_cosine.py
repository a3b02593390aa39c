import numpy as np
from pyspark.sql import functions as F

from graphmatch.functions import labels as L
from graphmatch.operators import cosine


def test_cosine_pairs_equal_a_nested_loop_in_blocks(spark):
    rng = np.random.default_rng(2)
    centre = rng.normal(size=(12, 8))
    rows = [(int(i), [float(x) for x in np.float32(centre[i % 12] + rng.normal(size=8))]) for i in range(300)]
    rows += [(7, rows[9][1]), (400, rows[3][1]), (None, rows[3][1]), (401, None), (402, [*rows[3][1][:7], None]), (403, rows[3][1][:5]), (404, rows[4][1][:5])]
    v = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    a, b = (v.select(F.col("vec_id").alias(i), F.col("embedding").alias(x)) for i, x in (("query_id", "x"), ("node_id", "y")))
    c = L.cosine(F.col("x"), F.col("y"))
    want = sorted(tuple(r) for r in a.join(b, F.col("query_id") < F.col("node_id")).where(c >= 0.55).select("query_id", "node_id", c).collect())
    found = cosine.cosine_pairs(v, 0.55, block=40)
    assert "NestedLoop" not in found._jdf.queryExecution().toString() and "CartesianProduct" not in found._jdf.queryExecution().toString()
    assert sorted(tuple(r) for r in found.collect()) == want and len(want) > 1000


def test_a_vector_of_zeros_has_a_nan_with_all_others(spark):
    v = spark.createDataFrame([(1, [0.0, 0.0]), (2, [1.0, 0.0]), (3, [0.0, 1.0])], "vec_id bigint, embedding array<float>")
    assert sorted((r[0], r[1], np.isnan(r[2])) for r in cosine.cosine_pairs(v, 0.55).collect()) == [(1, 2, True), (1, 3, True)]
    assert cosine.cosine_pairs(v.where("false"), 0.55).count() == 0


def test_plug_cosine_has_no_nested_loop(spark):
    from graphmatch.plans.search_queries import QUERIES

    plan = QUERIES["plug_cosine"](spark, "/root/testdata/sf0.001")._jdf.queryExecution().toString()
    assert "NestedLoop" not in plan and "CartesianProduct" not in plan
