"""Graphs and trees that several queries of a session share, each built once and kept in reliable checkpoints."""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession

from levelset.checkpoints import cut, shared_checkpoints
from levelset.operators.graph import Graph, build_graph
from levelset.operators.heavy import heavy_set
from levelset.operators.search import Search, search
from levelset.sources.graphs import pairs

_kept: dict = {}


class Workspace:
    """What the queries of one session and one folder of tables have in common."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    @property
    def digest(self) -> str:
        """A name of the folder of tables that is the same in every process."""
        return hashlib.md5(self.sf_dir.encode()).hexdigest()[:12]

    def scratch(self, name: str) -> str:
        """A path of this name in the shared folder."""
        return f"{shared_checkpoints(self.spark)}/{name}-{self.digest}"

    def _once(self, key: tuple, make):
        key = (self.spark.sparkContext.applicationId, self.sf_dir, *key)
        if key not in _kept:
            _kept[key] = make()
        return _kept[key]

    def graph(self, name: str) -> Graph:
        return self._once(("graph", name), lambda: build_graph(pairs(self.spark, self.sf_dir, name)))

    def search(self, name: str) -> Search:
        return self._once(("search", name), lambda: search(self.graph(name), direction="top_down"))

    def tree(self, name: str) -> DataFrame:
        return self.search(name).tree

    def heavy(self, name: str, lb: int) -> DataFrame:
        return self._once(("heavy", name, lb), lambda: cut(heavy_set(self.graph(name), lb)))
