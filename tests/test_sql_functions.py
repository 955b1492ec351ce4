from pyspark.sql import functions as F

from pathsieve.functions import sql
from pathsieve.functions.space import GridSpec
from pathsieve.operators import query as q


def test_sql_functions_agree_with_expressions(spark):
    sql.register(spark)
    df = spark.range(500).selectExpr("id * 7919 % 50000 as x", "id * 104729 % 50000 as y")
    g = GridSpec(32)
    df.withColumn("cell", g.cell(F.col("x"), F.col("y"))).createOrReplaceTempView("places")
    assert spark.sql("SELECT * FROM places WHERE ps_raster(x, y, 32) <> cell OR NOT ps_in_box(x, y, 0, 0, 50000, 50000)").count() == 0
    assert spark.sql("SELECT ps_fold(-1) AS a, ps_fold(50000) AS b, ps_step(13, 6) AS c").first() == (0, 49_999, 2)
    mine = {r.cell for r in spark.sql("SELECT * FROM ps_region_cells(1000, 2000, 9000, 7000, 32)").collect()}
    one = spark.createDataFrame([(0, 1000, 2000, 9000, 7000, 0, 1)], "query_id bigint, x_lo bigint, y_lo bigint, x_hi bigint, y_hi bigint, step_now bigint, step_target bigint")
    assert mine == {r.cell for r in q.region_cells(one, g).collect()}
