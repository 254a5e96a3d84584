"""Which indexes would help a workload: candidates from its plans, costs with indexes that need not exist, and a choice under a budget."""

from __future__ import annotations

from collections.abc import Sequence
from dataclasses import dataclass
from typing import Any

from pyspark.sql import DataFrame, SparkSession

from lakeindex.config import IndexConfig
from lakeindex.oplog import states
from lakeindex.oplog.entry import DataFile, LogEntry
from lakeindex.plans.cost import CostVector, cost, width
from lakeindex.plans.jvm import jvm_of
from lakeindex.plans.rules import Leaf, Rewriter
from lakeindex.plans.session import catalog_of
from lakeindex.sources.files import Source, resolve, signature


def hypothetical(df_or_leaf: DataFrame | Leaf, config: IndexConfig, spark: SparkSession | None = None) -> LogEntry:
    """An entry of an index that is not there: its size is its columns' share of the source's bytes."""
    if isinstance(df_or_leaf, Leaf):
        leaf = df_or_leaf
        source = Source(spark, leaf.format, leaf.roots, None, {}, leaf.files)  # type: ignore[arg-type]
        types, schema = leaf.types, '{"type":"struct","fields":[' + ",".join(f'{{"name":"{n}","type":"string","nullable":true,"metadata":{{}}}}' for n in leaf.types) + "]}"
    else:
        source = resolve(df_or_leaf)
        types, schema = {f.name: f.dataType.simpleString() for f in source.schema}, source.schema.json()
    files = source.files()
    size = int(sum(f.size for f in files) * width({*config.indexed, *config.included}, types))
    data = tuple(DataFile("", size // config.buckets, b, 0, 1) for b in range(config.buckets))
    return LogEntry(0, "create", states.ACTIVE, config, source_format=source.format, source_schema=schema, roots=source.roots, files=files, data=data, signature=signature(files), stats={"hypothetical": True})


@dataclass
class Query:
    plan: Any
    nodes: list[dict]
    leaves: list[Leaf]
    weight: float = 1.0


class _Nothing:
    """A catalog without indexes."""

    def __init__(self, real: Any, entries: Sequence[LogEntry] = ()) -> None:
        self.real, self.entries, self.system = real, list(entries), real.system

    def visible(self) -> list[LogEntry]:
        return self.entries

    def roots(self) -> set[str]:
        return {r for e in self.entries for r in e.roots}

    def paused(self) -> Any:
        return self.real.paused()


class Advisor:
    """Costs and recommendations for a list of queries, optionally weighted."""

    def __init__(self, spark: SparkSession, workload: Sequence[DataFrame], weights: Sequence[float] | None = None) -> None:
        self.spark, self.catalog, self.jvm = spark, catalog_of(spark), jvm_of(spark)
        self.queries: list[Query] = []
        self._known: dict[tuple[int, tuple[str, ...]], tuple[CostVector, list[str]]] = {}
        with self.catalog.paused():
            for k, df in enumerate(workload):
                plan = df.select("*")._jdf.queryExecution().optimizedPlan()
                nodes = self.jvm.describe(plan)
                rewriter = Rewriter(spark, _Everything(self.catalog))
                self.queries.append(Query(plan, nodes, rewriter.located(plan, nodes), weights[k] if weights else 1.0))

    def cost(self, query: Query, entries: Sequence[LogEntry]) -> tuple[CostVector, list[str]]:
        rewriter = Rewriter(self.spark, _Nothing(self.catalog, entries))
        rewriter.seek = lambda leaf, options: None  # type: ignore[method-assign]
        choices, joins = rewriter.choose(query.nodes, query.leaves)
        plain = cost(query.nodes, query.leaves, {}, [])
        best = cost(query.nodes, query.leaves, choices, joins)
        return (best, sorted({c.entry.config.name for c in choices.values()})) if best.total < plain.total else (plain, [])

    def total(self, entries: Sequence[LogEntry]) -> float:
        """The workload's cost; a query is costed anew only where other indexes of its own tables are at hand."""
        out = 0.0
        for k, q in enumerate(self.queries):
            roots = {leaf.roots for leaf in q.leaves}
            own = [e for e in entries if e.roots in roots]
            key = k, tuple(sorted(f"{e.config.name}:{e.id}:{e.config.buckets}:{len(e.config.included)}" for e in own))
            if key not in self._known:
                self._known[key] = self.cost(q, own)
            out += q.weight * self._known[key][0].total
        return out

    def what_if(self, configs: Sequence[tuple[DataFrame, IndexConfig]]) -> DataFrame:
        """``query, before, after, gain_pct, indexes`` for each query."""
        entries = [hypothetical(df, c) for df, c in configs]
        rows = []
        for k, q in enumerate(self.queries):
            (a, _), (b, used) = self.cost(q, []), self.cost(q, entries)
            rows.append((k, a.total, b.total, 100 * (1 - b.total / a.total) if a.total else 0.0, used))
        return self.spark.createDataFrame(rows, "query int, before double, after double, gain_pct double, indexes array<string>")

    def candidates(self, buckets: int = 8) -> list[list[LogEntry]]:
        """Items to choose: single indexes for conditions and groups, pairs for joins; equal keys share one payload."""
        wanted: dict[tuple[tuple[str, ...], tuple[str, ...]], set[str]] = {}
        leaf_of: dict[tuple[str, ...], Leaf] = {}
        singles: set[tuple[tuple[str, ...], tuple[str, ...]]] = set()
        pairs: set[tuple] = set()
        for q in self.queries:
            tops = {x.top: x for x in q.leaves}
            for leaf in q.leaves:
                leaf_of[leaf.roots] = leaf
                keys = [(n,) for n in sorted(leaf.filtered)]
                up = q.nodes[leaf.top]["up"]
                if up >= 0 and q.nodes[up]["cls"] == "Aggregate":
                    by = tuple(leaf.names[x] for x in q.nodes[up]["by"] if x in leaf.names)
                    keys += [by] if by else []
                for k in keys:
                    wanted.setdefault((leaf.roots, k), set()).update(leaf.required)
                    singles.add((leaf.roots, k))
            for n in q.nodes:
                if n["cls"] != "Join":
                    continue
                below = [m["i"] for m in q.nodes if m["up"] == n["i"]]
                a, b = (tops.get(k) for k in below)
                keys = [c["eq"] for c in n["on"] if "eq" in c]
                if a is None or b is None or not keys:
                    continue
                ka = tuple(a.names.get(x, a.names.get(y, "")) for x, y in keys)
                kb = tuple(b.names.get(y, b.names.get(x, "")) for x, y in keys)
                if all(ka) and all(kb):
                    wanted.setdefault((a.roots, ka), set()).update(a.required)
                    wanted.setdefault((b.roots, kb), set()).update(b.required)
                    pairs.add(((a.roots, ka), (b.roots, kb)))
        made: dict[Any, LogEntry] = {}
        for (roots, keys), need in sorted(wanted.items()):
            table = roots[0].rstrip("/").rsplit("/", 1)[-1].split(".")[0]
            config = IndexConfig(f"{table}_{'_'.join(keys)}", keys, tuple(sorted(need - set(keys))), buckets)
            made[roots, keys] = hypothetical(leaf_of[roots], config, self.spark)
        items = [[made[s]] for s in sorted(singles)]
        return items + [list({id(made[k]): made[k] for k in p}.values()) for p in sorted(pairs)]

    def recommend(self, max_indexes: int = 10, budget_bytes: int = 1 << 60, least_gain: float = 1e-3) -> DataFrame:
        """The choice as a table: ``rank, name, indexed, included, bytes, gain_pct, total_gain_pct``."""
        _, rows = self.choose(max_indexes, budget_bytes, least_gain)
        return self.spark.createDataFrame(rows, "rank int, name string, indexed array<string>, included array<string>, bytes long, gain_pct double, total_gain_pct double")

    def choose(self, max_indexes: int = 10, budget_bytes: int = 1 << 60, least_gain: float = 1e-3, buckets: int = 8) -> tuple[list[LogEntry], list[tuple]]:
        """Greedy by gain a byte, costs taken anew after each pick, until the number, the bytes or the gains run out."""
        chosen: list[LogEntry] = []
        items, base = self.candidates(buckets), self.total([])
        now, rows = base, []
        while items and len(chosen) < max_indexes:
            best = None
            for item in items:
                new = [e for e in item if e.config.name not in {c.config.name for c in chosen}]
                size = sum(e.bytes for e in new)
                if not new or len(chosen) + len(new) > max_indexes or sum(e.bytes for e in chosen) + size > budget_bytes:
                    continue
                after = self.total([*chosen, *new])
                score = ((now - after) / max(1, size), item[0].config.name)
                if now - after > least_gain * base and (best is None or score > best[0]):
                    best = (score, item, new, after)
            if best is None:
                break
            _, item, new, after = best
            items.remove(item)
            chosen += new
            for e in new:
                rows.append((len(rows) + 1, e.config.name, list(e.config.indexed), list(e.config.included), e.bytes, 100 * (now - after) / base / len(new), 100 * (base - after) / base))
            now = after
        return chosen, rows

    def source_of(self, entry: LogEntry) -> DataFrame:
        """The plain read that an entry's index is made of, as the workload's plans have it."""
        leaf = next(leaf for q in self.queries for leaf in q.leaves if leaf.roots == entry.roots)
        return self.jvm.frame(leaf.relation)

    def exhaustive(self, items: Sequence[list[LogEntry]], max_indexes: int, budget_bytes: int) -> float:
        """The least workload cost over all subsets of items: for tests, with few of them."""
        best = self.total([])
        for mask in range(1 << len(items)):
            some = list({e.config.name: e for k, item in enumerate(items) if mask >> k & 1 for e in item}.values())
            if len(some) <= max_indexes and sum(e.bytes for e in some) <= budget_bytes:
                best = min(best, self.total(some))
        return best

    def audit(self) -> DataFrame:
        """What each existing index is worth: how much the workload's cost would grow without it."""
        entries = self.catalog.visible()
        now = self.total(entries)
        rows = [(e.config.name, e.bytes, self.total([x for x in entries if x is not e]) - now) for e in entries]
        return self.spark.createDataFrame([(n, b, lost, 100 * lost / max(now, 1e-9), lost <= 0) for n, b, lost in rows], "name string, bytes long, cost_without double, loss_pct double, unused boolean")


class _Everything(_Nothing):
    """A catalog to which every scan is of interest."""

    def __init__(self, real: Any) -> None:
        super().__init__(real)

    def roots(self) -> Any:
        return _All()


class _All(set):
    def __and__(self, other: Any) -> Any:
        return other

    def __rand__(self, other: Any) -> Any:
        return other

    def __or__(self, other: Any) -> Any:
        return self
