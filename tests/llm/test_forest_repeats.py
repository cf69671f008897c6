import numpy as np
from nearset.llm import forest
from pyspark.sql import functions as F


def test_repeated_query_rows_find_each_neighbour_once(spark):
    x = np.random.default_rng(2).standard_normal((60, 8))
    data = [(i, [float(v) for v in row]) for i, row in enumerate(x)]
    rows = lambda more: forest.nearest(spark.createDataFrame(data + more, "vec_id long, embedding array<double>"), F.col("vec_id") == 20, 20)
    once, twice = ([(r["rank"], r["vec_id"]) for r in rows(more).orderBy("rank").collect()] for more in ([], [data[20]]))
    assert len({v for _, v in twice}) == 20 and once == twice
