"""The engine from SQL: views of the graph and table functions for keywords and trees."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from attrloom.evaluation import workloads
from attrloom.operators import matchers, values
from attrloom.plans import graph as graphs
from attrloom.plans.trees import kbest
from attrloom.sources import catalog


def register(spark: SparkSession, sf_dir: str, relations: list[str] = catalog.GOLD_RELATIONS) -> None:
    """Views ``nodes``, ``edges``, ``value_index``, ``alignments``, and the table functions ``top_trees(first, second, k)``
    and ``near_relations(keyword, radius)``. The functions work on the graph as it is now, which is metadata-sized."""
    nodes = catalog.scan_catalog(spark, sf_dir, relations)
    nodes.createOrReplaceTempView("nodes")
    catalog.containment_edges(nodes).union(catalog.key_edges(nodes)).createOrReplaceTempView("edges")
    values.value_index(spark, sf_dir, relations).createOrReplaceTempView("value_index")
    matchers.pairwise_top(matchers.directed(matchers.metadata_scores(matchers.attribute_table(nodes)))).createOrReplaceTempView("alignments")
    g = workloads.base_graph(spark, sf_dir, relations)

    def expanded(*words: str):
        hits = [(w, n, True, 1.0) for w in words for n in g.kinds if n == w or n.split(".")[-1] == w]
        return graphs.expand(g, list(words), hits)

    @F.udtf(returnType="place int, cost double, edges string")
    class TopTrees:
        def eval(self, first: str, second: str, k: int):
            q, terminals = expanded(first, second)
            for i, t in enumerate(kbest(q, terminals, k)):
                yield i, float(t.cost), t.id

    @F.udtf(returnType="relation string")
    class NearRelations:
        def eval(self, word: str, radius: float):
            q, terminals = expanded(word)
            for r in sorted({q.relation[n] for n in q.distances(terminals, float(radius)) if n in q.relation}):
                yield (r,)

    spark.udtf.register("top_trees", TopTrees)
    spark.udtf.register("near_relations", NearRelations)
