"""The stored index of a graph, which every method shares: postings by keyword and distances by source and band."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from closeset.model import Graph
from closeset.operators import distance, keywords
from closeset.plans.stages import covered, exists, stage_path
from closeset.sources.tables import read_banded, write_banded

#: A keyword's or a source's rows lie together in files, so that footers tell which row groups to read.
BAND = 1000


@dataclass(frozen=True)
class SearchIndex:
    """Tables under a path: nodes, edges, postings(keyword, node_id), and dist(src, dst, d, pred, hops) up to r_max."""

    spark: SparkSession
    path: str
    r_max: int
    directed: bool = False

    def _table(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{name}")

    @property
    def nodes(self) -> DataFrame:
        return self._table("nodes")

    @property
    def edges(self) -> DataFrame:
        return self._table("edges")

    def content(self, terms: list[str]) -> DataFrame:
        """pos, node_id of a query: a filter on keyword reaches the scan of the postings."""
        words = sorted({w for _, ws in keywords.parse(terms) for w in ws})
        return keywords.content_nodes(self._table("postings").where(F.col("keyword").isin(words)), terms)

    def within(self, r: int) -> DataFrame:
        """Distances up to r: whole bands beyond it are not read."""
        covered(r, self.r_max)
        return read_banded(self.spark, f"{self.path}/dist", r, BAND)


def build(graph: Graph, path: str, r_max: int, sources: DataFrame | None = None, directed: bool = False) -> SearchIndex:
    """Write the index of a graph; sources (node_id) are the nodes that queries may ask for, all nodes without."""
    spark = graph.nodes.sparkSession
    graph.nodes.write.parquet(f"{path}/nodes")
    graph.edges.repartitionByRange("src").sortWithinPartitions("src").write.parquet(f"{path}/edges")
    index = SearchIndex(spark, path, r_max, directed)
    postings = keywords.build_postings(index.nodes)
    postings.repartitionByRange("keyword", "node_id").sortWithinPartitions("keyword", "node_id").write.parquet(f"{path}/postings")
    ends = index.nodes.select("node_id") if sources is None else sources
    write_banded(distance.bounded_index(index.edges, ends, r_max), f"{path}/dist", BAND)
    return index


_STORED: dict[tuple, SearchIndex] = {}


def stored(spark: SparkSession, name: str, sf_dir: str, r_max: int, graph, kinds: tuple[str, ...] | None = None, sources: DataFrame | None = None) -> SearchIndex:
    """The index of graph(spark, sf_dir), built once in an application and for its radius; later calls read it.

    kinds limits the sources to nodes of these kinds, or sources(node_id) names them.
    """
    key = (spark.sparkContext.applicationId, name, sf_dir, r_max)
    found = _STORED.get(key)
    if found is None or not exists(spark, f"{found.path}/dist/_SUCCESS"):
        g = graph(spark, sf_dir)
        ends = g.nodes.where(F.col("kind").isin(*kinds)).select("node_id") if kinds else sources
        found = _STORED[key] = build(g, stage_path(spark, f"index-{name}"), r_max, ends)
    return found
