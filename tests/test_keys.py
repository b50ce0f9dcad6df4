"""Groups of over 1,000 members: no two turns or links share a node, and none meets the next group's."""

from pyspark.sql import functions as F

from closeset import graphs


def test_member_keys(spark):
    rows = spark.range(0, 3).select(F.col("id").alias("g")).crossJoin(spark.range(0, 4000).select(F.col("id").alias("m")))
    keys = rows.select("g", "m", graphs.member_key(F.col("g"), F.col("m")).alias("k"))
    assert keys.select("k").distinct().count() == 12_000
    assert keys.where("m < 1000 and k <> g * 1000 + m").count() == 0


def test_long_conversation(spark, sf, tmp_path):
    kind = spark.read.parquet(f"{sf}/conversations.parquet").schema
    values = {"conv_id": F.when(F.col("id") < 1500, 7).otherwise(8), "turn": F.when(F.col("id") < 1500, F.col("id")).otherwise(F.col("id") - 1500)}
    rows = spark.range(2300).select(*[values.get(f.name, F.lit(None)).cast(f.dataType).alias(f.name) for f in kind])
    rows.write.parquet(f"{tmp_path}/conversations.parquet")
    g = graphs.turn(spark, str(tmp_path))
    assert g.nodes.select("node_id").distinct().count() == 2300 and g.edges.count() == 2 * (1499 + 799)
    assert g.edges.groupBy("src").count().where("count > 2").count() == 0


def test_page_of_many_links(spark, sf, tmp_path):
    kind = spark.read.parquet(f"{sf}/pages.parquet").schema
    html = {1: "".join(f'<a href="/p{i}">' for i in range(1300)), 2: "".join(f'<a href="/q{i}">' for i in range(600))}
    values = {"page_id": F.col("id"), "url": F.lit("http://h.test/"), "html": F.when(F.col("id") == 1, html[1]).otherwise(html[2])}
    spark.range(1, 3).select(*[values.get(f.name, F.lit(None)).cast(f.dataType).alias(f.name) for f in kind]).write.parquet(f"{tmp_path}/pages.parquet")
    g = graphs.web(spark, str(tmp_path))
    links = g.nodes.where("kind = 'link'")
    assert links.count() == links.select("node_id").distinct().count() == 1900
    assert g.edges.count() == 2 * (1900 + 2)
