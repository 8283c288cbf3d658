from pyspark.sql import functions as F

from netrecur.functions.vectors import register
from netrecur.sources.graphs import worked_example
from netrecur.sources.sinks import read_snapshot, save_bucketed, write_snapshot


def test_snapshots_are_repeatable(spark, tmp_path):
    g, folder = worked_example(spark), str(tmp_path / "routes")
    write_snapshot(g.limit(2), folder, 1)
    write_snapshot(g, folder, 2)
    write_snapshot(g, folder, 2)
    assert read_snapshot(spark, folder).count() == 6 and read_snapshot(spark, folder, 1).count() == 2


def test_bucketed_tables_join_without_exchange(spark):
    g = worked_example(spark)
    a, b = save_bucketed(g, "links_by_dst", "dst", 4), save_bucketed(g, "links_by_src", "src", 4)
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        joined = a.select(F.col("src").alias("s"), F.col("dst").alias("m")).join(b, F.col("m") == F.col("src"))
        assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString() and joined.count() == 6
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)
        spark.sql("DROP TABLE links_by_dst")
        spark.sql("DROP TABLE links_by_src")


def test_sql_functions(spark):
    register(spark)
    row = spark.sql("SELECT in_path(array(1L, 2L), 2L) AS a, prepend_link(0L, array(1L, 2L)) AS b, path_suffixes(array(1L, 2L, 3L)) AS c").first()
    assert row.a and row.b == [0, 1, 2] and row.c == [[1, 2, 3], [2, 3]]
