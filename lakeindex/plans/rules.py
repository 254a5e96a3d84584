"""Index-aware rewriting of optimized plans: which scans an index may replace, which one should, and the new plan."""

from __future__ import annotations

import json
from collections.abc import Iterable
from dataclasses import dataclass, field
from functools import cached_property, lru_cache
from typing import Any

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.config import ORIGIN, SHADOW, setting
from lakeindex.functions import bloom_positions, bloom_size, can_match, tokens
from lakeindex.operators.kinds import KINDS, relation, scan
from lakeindex.oplog.entry import FileEntry, LogEntry
from lakeindex.plans.cost import bytes_of, cost
from lakeindex.plans.jvm import jvm_of
from lakeindex.sources.files import FORMATS, FileDelta, Source, diff, signature, spread, tidy

#: Why an index was or was not used.
USED, NOT_COVERED, NOT_LEADING, TOO_STALE, NO_LINEAGE, KEY_MISMATCH, NOT_CHEAPEST, HIDDEN, METADATA = (
    "USED", "NOT_COVERED", "NOT_LEADING", "TOO_STALE", "NO_LINEAGE", "KEY_MISMATCH", "NOT_CHEAPEST", "HIDDEN", "METADATA_COLUMN",
)


@dataclass
class Leaf:
    """A scan and the projections and filters right above it."""

    i: int
    top: int
    format: str
    roots: tuple[str, ...]
    names: dict[int, str]
    types: dict[str, str]
    required: set[str]
    where: list[dict]
    projected: bool
    relation: Any = None
    files: tuple[tuple[str, int, int], ...] = ()

    @cached_property
    def signature(self) -> str:
        """That of the files as they are now."""
        return signature(FileEntry(-1, tidy(p), size, mtime) for p, size, mtime in self.files)

    @property
    def filtered(self) -> set[str]:
        return {self.names[r[0]] for c in self.where if c["cls"] != "IsNotNull" for r in c["refs"] if r[0] in self.names}


@dataclass
class Choice:
    """An index for a leaf, with what the source has changed since."""

    leaf: Leaf
    entry: LogEntry
    role: str
    delta: FileDelta = field(default_factory=lambda: FileDelta((), ()))
    files: list | None = None


@lru_cache(1024)
def _columns(schema: str) -> frozenset[str]:
    return frozenset(f["name"] for f in json.loads(schema)["fields"]) if schema else frozenset()


def leaves(nodes: list[dict], system: str) -> list[Leaf]:
    """The scans of a described plan that an index may replace."""
    out = []
    for n in nodes:
        if "roots" not in n or n["stream"] or n["bucketed"] or n["format"] not in FORMATS:
            continue
        roots = tuple(tidy(r) for r in n["roots"])
        if system and any(r.startswith(system) for r in roots):
            continue
        names = {a[0]: a[1] for a in n["out"]}
        top, up, needed, where, projected = n["i"], n["up"], set(), [], False
        while up >= 0 and (nodes[up]["cls"] == "Filter" and all(c["fixed"] for c in nodes[up]["where"]) or nodes[up]["cls"] == "Project" and all(p[2] for p in nodes[up]["project"])):
            p = nodes[up]
            if p["cls"] == "Filter":
                where += p["where"]
            if not projected:
                needed |= {r[0] for r in p["refs"]}
            projected |= p["cls"] == "Project"
            top, up = up, p["up"]
        if not projected:
            needed |= set(names)
        if needed - set(names):
            continue
        out.append(Leaf(n["i"], top, FORMATS[n["format"]], roots, names, {a[1]: a[3] for a in n["out"]}, {names[x] for x in needed}, where, projected))
    return out


class Rewriter:
    """Rewrites plans of one session with the indexes its catalog shows."""

    def __init__(self, spark: SparkSession, catalog: Any) -> None:
        self.spark, self.catalog, self.jvm = spark, catalog, jvm_of(spark)
        self.reasons: list[tuple[str, str, str]] = []
        self.extra: list[LogEntry] = []
        self.hint: set[str] = set()

    # --- choosing -----------------------------------------------------------------------------------------------

    def _why(self, leaf: Leaf | None, entry: LogEntry | None, code: str) -> None:
        self.reasons.append((leaf.roots[0].rsplit("/", 1)[-1] if leaf else "", entry.config.name if entry else "", code))

    def usable(self, leaf: Leaf) -> list[Choice]:
        """Visible indexes of the leaf's source, fresh or with a change that may be made up for."""
        out = []
        hint = self.hint
        for entry in [*self.catalog.visible(), *self.extra]:
            if entry.source_format != leaf.format or entry.roots != tuple(sorted(leaf.roots)) and entry.roots != leaf.roots:
                continue
            if hint and entry.config.name not in hint:
                self._why(leaf, entry, HIDDEN)
                continue
            delta = FileDelta((), ())
            if entry.signature != leaf.signature:  # listings are compared for stale indexes alone
                current = Source(self.spark, leaf.format, leaf.roots, None, {}, leaf.files).files(entry.files)  # type: ignore[arg-type]
                delta = diff(entry.files, current)
            if delta:
                ratio = spread(entry, delta)
                kind = KINDS[entry.config.kind]
                if setting(self.spark, "hybrid.enabled") != "true" or ratio["append_ratio"] > float(setting(self.spark, "hybrid.max_append_ratio")) or ratio["delete_ratio"] > float(setting(self.spark, "hybrid.max_delete_ratio")):
                    self._why(leaf, entry, TOO_STALE)
                    continue
                if delta.deleted and kind.covers and not entry.config.lineage:
                    self._why(leaf, entry, NO_LINEAGE)
                    continue
            out.append(Choice(leaf, entry, "", delta))
        return out

    def covers(self, c: Choice) -> bool:
        have = {*c.entry.config.indexed, *c.entry.config.included}
        return KINDS[c.entry.config.kind].covers and c.leaf.required <= have and c.leaf.required <= _columns(c.entry.source_schema)

    def pair(self, left: list[Choice], right: list[Choice]) -> tuple[Choice, Choice] | None:
        """Equal bucket counts first, the largest of them; else any pair, the smallest by bytes and then by name."""
        pairs = [(a, b) for a in left for b in right]
        if not pairs:
            return None
        equal = [(a, b) for a, b in pairs if a.entry.config.buckets == b.entry.config.buckets]
        size = lambda p: (p[0].entry.bytes + p[1].entry.bytes, p[0].entry.config.name, p[1].entry.config.name)
        if equal:
            most = max(a.entry.config.buckets for a, _ in equal)
            return min((p for p in equal if p[0].entry.config.buckets == most), key=size)
        return min(pairs, key=size)

    def choose(self, nodes: list[dict], found: list[Leaf], plan: Any = None) -> tuple[dict[int, Choice], list[tuple[int, Choice, Choice]]]:
        """Leaf number to index; and the joins that use a pair."""
        choices: dict[int, Choice] = {}
        joins: list[tuple[int, Choice, Choice]] = []
        self.hint = {x for x in setting(self.spark, "hint").split(",") if x}
        by_top = {x.top: x for x in found}
        options = {x.i: self.usable(x) for x in found}
        children: dict[int, list[int]] = {}
        for n in nodes:
            children.setdefault(n["up"], []).append(n["i"])
        for n in reversed(nodes):  # joins, innermost first
            if n["cls"] != "Join":
                continue
            a, b = (by_top.get(k) for k in children[n["i"]])
            keys = [c["eq"] for c in n["on"] if c["cls"] == "EqualTo" and "eq" in c]
            if a is None or b is None or not keys or a.i in choices or b.i in choices:
                continue
            sides: list[list[str]] = [[], []]
            for x, y in keys:
                x, y = (x, y) if x in a.names else (y, x)
                if x not in a.names or y not in b.names:
                    sides = [[], []]
                    break
                sides[0].append(a.names[x])
                sides[1].append(b.names[y])
            if not sides[0]:
                continue
            fit: list[list[Choice]] = []
            for leaf, own in ((a, sides[0]), (b, sides[1])):
                good = []
                for c in options[leaf.i]:
                    if not KINDS[c.entry.config.kind].bucketed or not KINDS[c.entry.config.kind].covers:
                        continue
                    if set(c.entry.config.indexed) != set(own):
                        self._why(leaf, c.entry, KEY_MISMATCH)
                    elif not self.covers(c):
                        self._why(leaf, c.entry, NOT_COVERED)
                    else:
                        good.append(c)
                fit.append(good)
            order = dict(zip(sides[0], sides[1], strict=True))
            best = self.pair([c for c in fit[0] if any([order[k] for k in c.entry.config.indexed] == list(d.entry.config.indexed) for d in fit[1])], [d for d in fit[1] if any([order[k] for k in c.entry.config.indexed] == list(d.entry.config.indexed) for c in fit[0])])
            if best and n["type"] in ("FULL OUTER", "RIGHT OUTER") and best[0].delta.appended or best and n["type"] not in ("INNER", "RIGHT OUTER") and best[1].delta.appended:
                best = None if best[0].delta.appended and best[1].delta.appended else best
            if best:
                for c in best:
                    c.role = "join"
                    choices[c.leaf.i] = c
                joins.append((n["i"], *best))
        singles = {}
        for leaf in found:
            said = len(self.reasons)
            singles[leaf.i] = self.single(nodes, leaf, options[leaf.i])
            if leaf.i in choices:
                del self.reasons[said:]  # a side of a join: asked only in case the pair is dropped
            elif (one := singles[leaf.i]) is not None:
                choices[leaf.i] = one
        choices, joins = self.rank(nodes, found, choices, joins, singles)
        for leaf in found:
            if leaf.i not in choices and leaf.where:
                seek = self.seek(leaf, options[leaf.i])
                if seek is not None:
                    choices[leaf.i] = seek
        for c in choices.values():
            self._why(c.leaf, c.entry, USED)
        return choices, joins

    def single(self, nodes: list[dict], leaf: Leaf, options: list[Choice]) -> Choice | None:
        """The cheapest index for the conditions or the groups right above a leaf."""
        up = nodes[leaf.top]["up"]
        group = {leaf.names.get(x) for x in nodes[up]["by"]} if up >= 0 and nodes[up]["cls"] == "Aggregate" else set()
        fit = []
        for c in options:
            kind = KINDS[c.entry.config.kind]
            if not kind.covers:
                continue
            if not self.covers(c):
                self._why(leaf, c.entry, NOT_COVERED)
                continue
            leading = set(c.entry.config.indexed) if kind.name == "zorder" else set(c.entry.config.indexed[:1])
            if kind.bucketed and group and set(c.entry.config.indexed) <= group:
                fit.append((bytes_of(c, leaf, True) * 0.5, c, "aggregate"))
            elif leading & leaf.filtered:
                fit.append((bytes_of(c, leaf, True), c, "filter"))
            else:
                self._why(leaf, c.entry, NOT_LEADING)
        if not fit:
            return None
        _, best, role = min(fit, key=lambda x: (x[0], len(x[1].entry.config.included), x[1].entry.config.name))
        for _, other, _ in fit:
            if other is not best:
                self._why(leaf, other.entry, NOT_CHEAPEST)
        return Choice(leaf, best.entry, role, best.delta)

    def rank(self, nodes: list[dict], found: list[Leaf], choices: dict[int, Choice], joins: list[tuple[int, Choice, Choice]], singles: dict[int, Choice | None]) -> tuple[dict[int, Choice], list[tuple[int, Choice, Choice]]]:
        """The cheapest plan among those with some of these indexes, down to the one without any.

        Leaves out whatever makes the plan dearer, the dearest first: a pair of a join (its sides may still use an
        index alone), or a single index. What is left costs less than any plan one step from it, and less than the
        plan without indexes.
        """
        if not any(leaf.files for leaf in found):
            return choices, joins
        price = lambda c, j: cost(nodes, found, c, j).total
        now = price(choices, joins)
        while choices:
            steps = []
            for join in joins:
                a, b = join[1].leaf.i, join[2].leaf.i
                rest = [j for j in joins if j is not join]
                without = {i: c for i, c in choices.items() if i not in (a, b)}
                for kept in ((a, b), (a,), (b,), ()):
                    other = without | {i: one for i in kept if (one := singles[i]) is not None}
                    steps.append((price(other, rest), other, rest))
            paired = {x.leaf.i for j in joins for x in j[1:]}
            for i in choices:
                if i not in paired:
                    other = {k: c for k, c in choices.items() if k != i}
                    steps.append((price(other, joins), other, joins))
            least, other, rest = min(steps, key=lambda s: s[0])
            if least >= now:
                break
            for i, c in choices.items():
                if other.get(i) is not c:
                    self._why(c.leaf, c.entry, NOT_CHEAPEST)
            choices, joins, now = other, rest, least
        if choices and now >= price({}, []):
            for c in choices.values():
                self._why(c.leaf, c.entry, NOT_CHEAPEST)
            return {}, []
        return choices, joins

    # --- seeks --------------------------------------------------------------------------------------------------

    def _sql(self, leaf: Leaf, cond: dict) -> str:
        text = cond["sql"]
        for _, name, sql, _ in sorted(cond["refs"], key=lambda r: -len(r[2])):
            text = text.replace(sql, f"`{name}`")
        return text

    def seek(self, leaf: Leaf, options: Iterable[Choice]) -> Choice | None:
        """The source files that may hold matching rows, by an index that only tells where rows are."""
        best: Choice | None = None
        for c in options:
            if c.entry.config.kind in ("locator", "bloom", "minmax", "range") and not c.entry.data == ():
                keep = self.matching(leaf, c.entry)
                if keep is None:
                    continue
                fresh = {f.file_id for f in c.delta.appended}
                files = [f for f in Source(self.spark, leaf.format, leaf.roots, None, {}, leaf.files).files(c.entry.files) if f.file_id in keep or f.file_id in fresh]  # type: ignore[arg-type]
                if len(files) < len(leaf.files) and (best is None or len(files) < len(best.files or ())) and len(files) <= int(setting(self.spark, "seek.max_files")):
                    best = Choice(leaf, c.entry, "seek", c.delta, files)
        return best

    def matching(self, leaf: Leaf, entry: LogEntry) -> set[int] | None:
        """Ids of files that can match the leaf's conditions; None where the index says nothing, or names too many."""
        config, kind = entry.config, entry.config.kind
        if kind == "range":
            return None
        df = scan(self.spark, entry)
        ids: DataFrame | None = None
        with self.catalog.paused():
            if kind == "minmax":
                parts = [can_match(leaf.names[c["cmp"][0]], c["cmp"][1], c["cmp"][2]) for c in leaf.where if "cmp" in c and c["cmp"][1] in ("=", "<", "<=", ">", ">=") and leaf.names.get(c["cmp"][0]) in config.indexed]
                for c in leaf.where:
                    if c["cls"] == "In" and "is" in c and leaf.names.get(c["is"][0]) in config.indexed:
                        parts.append("(" + " OR ".join(can_match(leaf.names[c["is"][0]], "=", v) for v in c["is"][1]) + ")")
                ids = df.where(" AND ".join(parts)).select(ORIGIN) if parts else None
            elif kind == "locator":
                own = [c for c in leaf.where if c["refs"] and {r[1] for r in c["refs"]} <= set(config.indexed) and c["cls"] != "IsNotNull"]
                if own and config.indexed[0] in {r[1] for c in own for r in c["refs"]}:
                    ids = df.where(" AND ".join(self._sql(leaf, c) for c in own)).select(ORIGIN)
            else:
                for c in leaf.where:
                    if "is" not in c or c["cls"] not in ("EqualTo", "In") or leaf.names.get(c["is"][0]) not in config.indexed:
                        continue
                    found = bloom_hits(self.spark, entry, leaf.names[c["is"][0]], [f"cast({v} as string)" for v in c["is"][1]]).select(ORIGIN)
                    ids = found if ids is None else ids.intersect(found)
            return None if ids is None else few(self.spark, ids)

    # --- the new plan -------------------------------------------------------------------------------------------

    def branches(self, plan: Any, c: Choice) -> tuple[Any, Any | None]:
        """The leaf's chain over the index, and over the files that came since."""
        jvm, leaf = self.jvm, c.leaf
        chain = jvm.plans.get(plan, leaf.top)
        place = leaf.i - leaf.top
        index = self.catalog.relation(c.entry)
        index = jvm.plans.relabel(index, leaf.relation)
        day = SHADOW + (c.entry.config.indexed[0] if c.entry.config.indexed else "")
        if leaf.where and f'"{day}"' in c.entry.schema:
            key = next((i for i, n in leaf.names.items() if n == c.entry.config.indexed[0]), -1)
            if key in {r[0] for w in leaf.where for r in w["refs"]}:
                index = jvm.plans.byDay(index, chain, key, day)
        if c.delta.deleted:
            index = jvm.plans.without(index, ORIGIN, jvm.list([f.file_id for f in c.delta.deleted]))
        first = jvm.plans.swap(chain, jvm.map({place: index}))
        if not leaf.projected:
            first = jvm.plans.selectLike(first, chain)
        if not c.delta.appended:
            return first, None
        new = self.subset(leaf, c.delta.appended)
        second = jvm.plans.swap(chain, jvm.map({place: new}))
        return first, second if leaf.projected else jvm.plans.selectLike(second, chain)

    def subset(self, leaf: Leaf, files: Iterable[Any]) -> Any:
        options = dict(x.split("\t", 1) for x in self.jvm.plans.options(leaf.relation).splitlines() if "\t" in x)
        options.pop("path", None)
        options.pop("paths", None)
        if leaf.relation.relation().partitionSchema().length():
            options.setdefault("basePath", leaf.roots[0])
        schema = self.jvm.frame(leaf.relation).schema
        read = self.spark.read.format(leaf.format).options(**options).schema(schema).load([f.path for f in files])
        return self.jvm.plans.relabel(self.jvm.relation_of(read), leaf.relation)

    def apply(self, plan: Any) -> Any:
        """The rewritten plan, or the same one where nothing fits."""
        self.reasons = []
        self.catalog.look()
        jvm = self.jvm
        roots = {tidy(r) for r in jvm.plans.roots(plan).splitlines()}
        if not roots & (self.catalog.roots() | {r for e in self.extra for r in e.roots}):
            return plan
        plan = self.views(plan)
        nodes = jvm.describe(plan)
        found = self.located(plan, nodes)
        choices, joins = self.choose(nodes, found, plan)
        if not choices:
            return plan
        swaps: dict[int, Any] = {}
        done: set[int] = set()
        for at, a, b in joins:
            if not (a.delta.appended or b.delta.appended):
                continue
            join = self._join(plan, nodes, at, a, b)
            if join is not None:
                swaps[at] = join
                done |= {a.leaf.i, b.leaf.i}
        for i, c in choices.items():
            if i in done:
                continue
            if c.role == "seek":
                swaps[i] = self.subset(c.leaf, c.files or ()) if c.files else jvm.plans.relabel(self.empty(c.leaf), c.leaf.relation)
                continue
            one, two = self.branches(plan, c)
            if two is None:
                swaps[c.leaf.top] = one
            elif c.role == "aggregate":
                keys = [k for k, n in c.leaf.names.items() if n in c.entry.config.indexed]
                swaps[c.leaf.top] = jvm.plans.both(one, jvm.plans.dealt(two, jvm.list(keys), c.entry.config.buckets))
            else:
                swaps[c.leaf.top] = jvm.plans.both(one, two)
        return jvm.plans.swap(plan, jvm.map(swaps))

    def empty(self, leaf: Leaf) -> Any:
        """A scan of the first file, which holds no match; the filter above it stays."""
        first = Source(self.spark, leaf.format, leaf.roots, None, {}, leaf.files[:1]).files()  # type: ignore[arg-type]
        return self.subset(leaf, first)

    def located(self, plan: Any, nodes: list[dict]) -> list[Leaf]:
        found = leaves(nodes, self.catalog.system)
        known = self.catalog.roots() | {r for e in self.extra for r in e.roots}
        out = []
        for leaf in found:
            if not set(leaf.roots) & known:
                continue
            if "_metadata" in leaf.required:
                self._why(leaf, None, METADATA)
                continue
            leaf.relation = self.jvm.plans.get(plan, leaf.i)
            files = self.jvm.files(leaf.relation)
            if files is not None:
                leaf.files = tuple(files)
                out.append(leaf)
        return out

    def _join(self, plan: Any, nodes: list[dict], at: int, a: Choice, b: Choice) -> Any | None:
        """The join spread over a union, so that only the rows of new files move; for join types where that holds."""
        jvm, kind = self.jvm, nodes[at]["type"]
        (a1, a2), (b1, b2) = self.branches(plan, a), self.branches(plan, b)
        deal = lambda p, c: jvm.plans.dealt(p, jvm.list([k for n in c.entry.config.indexed for k, m in c.leaf.names.items() if m == n]), c.entry.config.buckets)
        a2 = deal(a2, a) if a2 is not None else None
        b2 = deal(b2, b) if b2 is not None else None
        join = jvm.plans.get(plan, at)
        made = lambda x, y: jvm.plans.swap(join, jvm.map({a.leaf.top - at: x, b.leaf.top - at: y}))
        left, right = kind in ("INNER", "LEFT OUTER", "LEFT SEMI", "LEFT ANTI"), kind in ("INNER", "RIGHT OUTER")
        if a2 is not None and b2 is None and left:
            return jvm.plans.both(made(a1, b1), made(a2, b1))
        if b2 is not None and a2 is None and right:
            return jvm.plans.both(made(a1, b1), made(a1, b2))
        if a2 is not None and b2 is not None and kind == "INNER":
            return jvm.plans.both(jvm.plans.both(made(a1, b1), made(a2, b1)), jvm.plans.both(made(a1, b2), made(a2, b2)))
        return None

    def views(self, plan: Any) -> Any:
        """Parts of the plan that are some view's query, replaced by its table while it is fresh."""
        for entry in self.catalog.visible():
            if entry.config.kind != "view" or "sql" not in entry.config.options:
                continue
            wanted = self.catalog.view_plan(entry)
            if wanted is None:
                continue
            nodes = self.jvm.describe(plan)
            for n in nodes:
                if n["cls"] not in ("Aggregate", "Project", "Join") or len(n["out"]) != len(entry.config.options["columns"]):
                    continue
                part = self.jvm.plans.get(plan, n["i"])
                if self.jvm.plans.same(part, wanted) and self.catalog.view_fresh(entry):
                    table = self.jvm.plans.standFor(self.catalog.relation(entry), part, self.jvm.list(list(entry.config.options["columns"])))
                    self._why(None, entry, USED)
                    return self.jvm.plans.swap(plan, self.jvm.map({n["i"]: table}))
        return plan


def few(spark: SparkSession, ids: DataFrame) -> set[int] | None:
    """Ids of files on the driver, or None where there are more than ``seek.max_files``: no more than that ever come."""
    most = int(setting(spark, "seek.max_files"))
    got = {r[0] for r in ids.distinct().limit(most + 1).collect()}
    return got if len(got) <= most else None


def bloom_hits(spark: SparkSession, entry: LogEntry, column: str, values: list[str]) -> DataFrame:
    """Files (``__origin``) whose filter has a value (SQL expressions of strings, ``v``); none that has one is missed.

    The values' bits are few and go to every part of the filters; bits are tested where the filters lie.
    """
    bits, hashes = bloom_size(entry.config.options.get("expected", 10_000), entry.config.options.get("fpp", 0.01))
    asked = spark.sql(f"SELECT explode(array({', '.join(values)})) AS v").distinct().select("v", F.explode(F.array_distinct(bloom_positions(F.col("v"), bits, hashes))).alias("at"))
    asked = asked.select("v", F.expr("bitmap_bucket_number(at + 1)").alias("p"), F.expr("bitmap_bit_position(at + 1)").alias("bit"), F.count("*").over(Window.partitionBy("v")).alias("need"))
    byte = F.expr("CAST(conv(hex(substring(bits, CAST(bit DIV 8 + 1 AS INT), 1)), 16, 10) AS INT)")
    sets = scan(spark, entry).where(F.col("column") == column)
    told = sets.join(F.broadcast(asked), F.col("part") == F.col("p")).withColumn("byte", byte).where("((byte >> CAST(bit % 8 AS INT)) & 1) = 1")
    return told.groupBy(ORIGIN, "v", "need").agg(F.countDistinct("p", "bit").alias("n")).where("n = need").select(ORIGIN, "v")


def bloom_files(spark: SparkSession, entry: LogEntry, column: str, values: list[str]) -> set[int] | None:
    """Ids of files whose filter has one of the values; None where they are too many to be worth it."""
    return few(spark, bloom_hits(spark, entry, column, values).select(ORIGIN))


def words_files(spark: SparkSession, entry: LogEntry, text: str) -> set[int] | None:
    """Files that may hold all words of a phrase, by an all-columns bloom index or an inverted list."""
    (words,) = spark.createDataFrame([(text,)], "t string").select(F.array_distinct(tokens(F.col("t")))).first()
    if entry.config.kind == "inverted":
        hits = scan(spark, entry).where(F.col("token").isin(*words)).select(ORIGIN, F.col("token").alias("v"))
    else:
        hits = bloom_hits(spark, entry, "*", ["'" + w.replace("\\", "\\\\").replace("'", "\\'") + "'" for w in words])
    return few(spark, hits.groupBy(ORIGIN).agg(F.countDistinct("v").alias("n")).where(F.col("n") == len(words)).select(ORIGIN))
