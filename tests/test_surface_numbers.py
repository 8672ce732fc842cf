"""Numbers at the edge of rounding."""

import duckdb
from pyspark.sql import types as T

from treequery.plans.surface import SURFACE


def test_products_of_floats_round_in_single_precision(spark, tmp_path):
    """Values whose product with 1000 rounds one way as float and another as double."""
    near = [((k + 0.5) / 1000) for k in range(-300, 300)]
    rows = [(i, [v]) for i, v in enumerate(near)]
    spark.createDataFrame(rows, T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType()))])).write.parquet(f"{tmp_path}/embeddings.parquet")
    query, sql = SURFACE["o16_arrays_maps"]
    con = duckdb.connect()
    con.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{tmp_path}/embeddings.parquet/*.parquet'")
    names = ["vec_id", "n", "positive", "total"]
    got = sorted(tuple(r[c] for c in names) for r in query(spark, str(tmp_path)).collect())
    assert got == sorted(con.sql(f"SELECT {', '.join(names)} FROM ({sql})").fetchall())
