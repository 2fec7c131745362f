"""Choice of a sample set and of the order in which its blocks are read."""

from __future__ import annotations

import re
from dataclasses import dataclass, field

from pyspark.sql import functions as F

from progtext.operators.samples import Catalog, SampleSet
from progtext.operators.stratified import interleaved

RANK = {"tail": 3, "stratified": 2, "uniform": 1}


@dataclass
class Query:
    words: list[str]
    where: str | None = None
    by: list[str] = field(default_factory=list)
    kind: str = "freq"

    def columns(self, known: list[str]) -> set[str]:
        """Attributes of WHERE and GROUP BY."""
        bare = re.sub(r"'(?:[^']|'')*'", " ", self.where or "")
        names = {x.lower() for x in re.findall(r"[A-Za-z_][A-Za-z_0-9]*", bare)} | {b.lower() for b in self.by}
        return {c for c in known if c.lower() in names}


@dataclass
class Plan:
    sample: SampleSet
    blocks: list[int]
    reason: str


def last_block(sample: SampleSet, where: str | None) -> int:
    """The last block that any stratum of the query lives to; the filter is evaluated on the strata, not on documents."""
    strata = sample.manifest
    return (strata if where is None else strata.where(where)).agg(F.max("block")).first()[0] or 0


def traversal(sample: SampleSet, where: str | None = None, order: str = "reverse") -> list[int]:
    """Uniform and tail sets from block 1 on; stratified sets from the last block of the queried strata down to 1."""
    if sample.kind != "stratified":
        return list(range(1, (sample.manifest.agg(F.max("block")).first()[0] or 0) + 1))
    top = last_block(sample, where)
    return interleaved(top) if order == "interleaved" else list(range(top, 0, -1))


def candidates(query: Query, catalog: Catalog) -> list[SampleSet]:
    """Uniform always; stratified if the query's columns are some of its columns and not none; tail if it knows all words."""
    out = []
    for sample in catalog.sets.values():
        own = query.columns(sample.data.columns)
        if sample.kind == "uniform" or sample.kind == "stratified" and own and own <= set(sample.cols):
            out.append(sample)
        elif sample.kind == "tail" and query.words and sample.words.where(F.col("word").isin(query.words)).distinct().count() == len(set(query.words)):
            out.append(sample)
    return out


def choose(query: Query, catalog: Catalog, order: str = "reverse") -> Plan:
    found = candidates(query, catalog)
    if not found:
        raise LookupError("no sample set of this collection can answer the query")
    best = max(RANK[s.kind] for s in found)
    top = [s for s in found if RANK[s.kind] == best]
    if best == RANK["stratified"]:
        share = {s.name: len(query.columns(s.data.columns)) / len(s.cols) for s in top}
        most = max(share.values())
        top = [s for s in top if share[s.name] == most]
        if len(top) > 1:
            top.sort(key=lambda s: (last_block(s, query.where), s.name))
    elif best == RANK["tail"]:
        top.sort(key=lambda s: (s.overhead, s.name))
    sample = top[0]
    return Plan(sample, traversal(sample, query.where, order), f"{sample.kind} set {sample.name} of {', '.join(sorted(s.name for s in found))}")


def named(query: Query, catalog: Catalog, name: str, order: str = "reverse") -> Plan:
    """A set that the caller names: its rounds tell of the set's own documents, also if it is no candidate."""
    sample = catalog.sets[name]
    return Plan(sample, traversal(sample, query.where, order), f"{sample.kind} set {name} as named")


def explain(query: Query, catalog: Catalog) -> str:
    plan = choose(query, catalog)
    shown = plan.blocks if len(plan.blocks) <= 6 else [*plan.blocks[:3], "...", plan.blocks[-1]]
    return f"{plan.reason}; blocks {', '.join(map(str, shown))}"


def plan_selectivity(plan: Plan, query: Query) -> float:
    """Share of the documents that the plan reads that pass the filter."""
    rows = plan.sample.data.where(F.col("block").isin(plan.blocks))
    passes = F.lit(True) if query.where is None else F.expr(query.where)
    r = rows.agg(F.count_if(passes), F.count("*")).first()
    return r[0] / r[1] if r[1] else 0.0
