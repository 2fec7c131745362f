"""The entry point: collections, their sample sets, and SQL over both."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession

from progtext.functions import words as word_functions
from progtext.operators import topk
from progtext.operators.samples import Catalog
from progtext.operators.stratified import cell_of
from progtext.plans import engine, planner, sqlfront
from progtext.sources.corpus import flat


class TextSession:
    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path = spark, path
        self.collections: dict[str, DataFrame] = {}
        self.catalogs: dict[str, Catalog] = {}
        self.lists: dict[str, tuple[list[str], DataFrame]] = {}
        word_functions.register(spark)

    def register(self, name: str, corpus: DataFrame) -> Catalog:
        """A collection by name, also as a view for exact statements."""
        self.collections[name] = corpus
        flat(corpus).createOrReplaceTempView(name)
        self.catalogs[name] = Catalog(self.spark, f"{self.path}/{name}" if self.path else None)
        return self.catalogs[name]

    def build_lists(self, name: str, by: list[str]) -> DataFrame:
        self.lists[name] = (by, topk.build_lists(self.collections[name], by).cache())
        return self.lists[name][1]

    def sql(self, text: str, until: engine.Stop | None = None, sample: str | None = None, **options) -> DataFrame | Iterator[list[engine.Round]]:
        """Rounds for a progressive statement, a DataFrame for all others. ``sample``: a set by name instead of the planner's choice."""
        statement = sqlfront.parse(text)
        way = sqlfront.route(statement, {n for n, c in self.catalogs.items() if c.sets} | set(self.lists))
        if way == "bypass":
            return self.spark.sql(statement.text)
        if way == "topk":
            return self._topk(statement)
        name = statement.clauses.get("FROM", "")
        if way == "progressive" and self.catalogs[name].sets:
            query, order = sqlfront.extract(statement), options.pop("order", "reverse")
            plan = planner.choose(query, self.catalogs[name], order) if sample is None else planner.named(query, self.catalogs[name], sample, order)
            return engine.run(plan, query, until, **options)
        return self.spark.sql(sqlfront.exact_sql(statement.text))

    def explain(self, text: str) -> str:
        statement = sqlfront.parse(text)
        way = sqlfront.route(statement, {n for n, c in self.catalogs.items() if c.sets})
        return planner.explain(sqlfront.extract(statement), self.catalogs[statement.clauses["FROM"]]) if way == "progressive" else way

    def _topk(self, statement: sqlfront.Statement) -> DataFrame:
        name, k, where = statement.clauses["FROM"], statement.calls[0].k, statement.clauses.get("WHERE")
        corpus = self.collections[name]
        if name in self.lists:
            by, lists = self.lists[name]
            own = planner.Query([], where).columns(flat(corpus).columns)
            if where is None:
                return topk.merge(lists, k)
            if own <= set(by):  # the filter picks whole lists
                cells = [r[0] for r in flat(corpus).where(where).select(cell_of(by)).distinct().collect()]
                return topk.merge(lists, k, cells)
        return topk.exact(corpus, k, where)
