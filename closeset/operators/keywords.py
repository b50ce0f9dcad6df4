"""The inverted index and the node sets of a query's keywords."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

TOKEN = "\\s+"


def build_postings(nodes: DataFrame) -> DataFrame:
    """keyword, node_id: each distinct lower-cased word of each node's text."""
    return nodes.select("node_id", F.explode(F.split(F.lower("text"), TOKEN)).alias("keyword")).where("keyword <> ''").select("keyword", "node_id").distinct()


def parse(terms: list[str]) -> list[tuple[int, list[str]]]:
    """(position, words) of each term; 'a+b' asks for nodes that hold both words."""
    return [(i, sorted({w for w in t.lower().split("+") if w})) for i, t in enumerate(terms, 1)]


def content_nodes(postings: DataFrame, terms: list[str]) -> DataFrame:
    """pos, node_id of the nodes that hold each term; an unknown word gives no rows."""
    spark = postings.sparkSession
    rows = [(pos, w, len(words)) for pos, words in parse(terms) for w in words]
    asked = spark.createDataFrame(rows or [(0, "", 1)], "pos int, keyword string, need int")
    hit = postings.join(F.broadcast(asked), "keyword")  # a query's words: a handful
    return hit.groupBy("pos", "node_id").agg(F.count(F.lit(1)).alias("n"), F.min("need").alias("need")).where("n = need").select("pos", "node_id")


def set_sizes(content: DataFrame, l: int) -> dict[int, int]:  # noqa: E741
    """How many nodes each position has; 0 for positions without any."""
    return {p: 0 for p in range(1, l + 1)} | {r["pos"]: r["n"] for r in content.groupBy("pos").agg(F.count(F.lit(1)).alias("n")).collect()}


def frequencies(postings: DataFrame) -> DataFrame:
    """keyword, df: how many nodes hold each word."""
    return postings.groupBy("keyword").agg(F.count(F.lit(1)).alias("df"))


def search(nodes: DataFrame, terms: list[str]) -> DataFrame:
    """content_nodes() straight from the nodes: words that no term asks for are dropped before anything is shuffled."""
    words = sorted({w for _, ws in parse(terms) for w in ws})
    found = F.array_intersect(F.split(F.lower("text"), TOKEN), F.array(*[F.lit(w) for w in words]).cast("array<string>"))
    return content_nodes(nodes.select("node_id", F.explode(found).alias("keyword")), terms)
