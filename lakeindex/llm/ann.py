"""Approximate nearest neighbours by learned partitions: a balanced neighbour graph and a small classifier."""

from __future__ import annotations

import math
import pickle
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lakeindex.llm.common import cut

#: Vectors that the partitions are learned from, neighbours in their graph, partitions, and rows a search task holds.
SAMPLE, DEGREE, PARTITIONS, SLICE = 8192, 10, 32, 8192
#: Rows beyond which a partition is parted again, by a sample and a classifier of its own.
LEAF = 16 * SLICE
#: Recall that the routed partitions of all levels must reach on held-out vectors of the samples; queries it is measured on.
RECALL, MEASURED = 0.97, 256


def _nearest(base: np.ndarray, query: np.ndarray, k: int, skip_self: bool) -> np.ndarray:
    """Places of each query's nearest base rows, block by block."""
    norm, out = (base**2).sum(1), np.empty((len(query), k), np.int64)
    for s in range(0, len(query), 512):
        d = norm - 2 * query[s : s + 512] @ base.T
        if skip_self:
            d[np.arange(len(d)), np.arange(s, s + len(d))] = np.inf
        out[s : s + 512] = np.argpartition(d, k - 1, axis=1)[:, :k]
    return out


def balanced_parts(graph: np.ndarray, parts: int, rng: np.random.Generator, rounds: int = 12, slack: float = 1.1) -> np.ndarray:
    """A part for each node, few edges cut, no part over ``slack`` times its share.

    Regions grow from random seeds along edges, then nodes move, largest gain first, to the part where most of their
    neighbours are and where there is room.
    """
    n = len(graph)
    room = int(np.ceil(slack * n / parts))
    sym = np.concatenate([np.stack([np.repeat(np.arange(n), graph.shape[1]), graph.ravel()]), np.stack([graph.ravel(), np.repeat(np.arange(n), graph.shape[1])])], axis=1)
    sym = sym[:, np.argsort(sym[0], kind="stable")]
    at = np.searchsorted(sym[0], np.arange(n + 1))
    part = np.full(n, -1)
    load = np.zeros(parts, np.int64)
    fronts = [[int(x)] for x in rng.permutation(n)[:parts]]
    spare = iter(rng.permutation(n))
    placed = 0
    while placed < n:
        p = int(np.argmin(load))
        node = -1
        while fronts[p] and node < 0:
            x = fronts[p].pop(0)
            node = x if part[x] < 0 else -1
        if node < 0:
            node = next(x for x in spare if part[x] < 0)
        part[node] = p
        load[p] += 1
        placed += 1
        fronts[p] += [int(y) for y in sym[1, at[node] : at[node + 1]] if part[y] < 0]
    for _ in range(rounds):
        votes = np.bincount(sym[0] * parts + part[sym[1]], minlength=n * parts).reshape(n, parts)
        best = votes.argmax(1)
        gain = votes[np.arange(n), best] - votes[np.arange(n), part]
        moved = 0
        for x in np.argsort(-gain, kind="stable"):
            if gain[x] <= 0:
                break
            if load[best[x]] < room:
                load[part[x]] -= 1
                load[best[x]] += 1
                part[x] = best[x]
                moved += 1
        if not moved:
            break
    return part


@dataclass
class Router:
    """One hidden layer and a softmax over partitions; ``probes`` most probable ones answer a query."""

    centre: np.ndarray
    scale: float
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: np.ndarray
    probes: int

    def scores(self, x: np.ndarray) -> np.ndarray:
        h = np.maximum((x - self.centre) * self.scale @ self.w1 + self.b1, 0)
        return h @ self.w2 + self.b2


def _train(x: np.ndarray, soft: np.ndarray, rng: np.random.Generator, hidden: int = 128, epochs: int = 30) -> Router:
    centre = x.mean(0)
    scale = float(1 / max(np.sqrt(((x - centre) ** 2).mean()), 1e-12))
    z = (x - centre) * scale
    p = [rng.normal(0, np.sqrt(2 / z.shape[1]), (z.shape[1], hidden)), np.zeros(hidden), rng.normal(0, np.sqrt(1 / hidden), (hidden, soft.shape[1])), np.zeros(soft.shape[1])]
    m, v, step = [np.zeros_like(a) for a in p], [np.zeros_like(a) for a in p], 0
    for epoch in range(epochs):
        rate = 3e-3 * 0.9**epoch
        order = rng.permutation(len(z))
        for s in range(0, len(z), 256):
            b = order[s : s + 256]
            h = np.maximum(z[b] @ p[0] + p[1], 0)
            o = h @ p[2] + p[3]
            o = np.exp(o - o.max(1, keepdims=True))
            e = (o / o.sum(1, keepdims=True) - soft[b]) / len(b)
            back = (e @ p[2].T) * (h > 0)
            step += 1
            for i, g in enumerate((z[b].T @ back, back.sum(0), h.T @ e, e.sum(0))):
                m[i] = 0.9 * m[i] + 0.1 * g
                v[i] = 0.999 * v[i] + 0.001 * g * g
                p[i] -= rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    return Router(centre, scale, *p, probes=1)


def learn(x: np.ndarray, partitions: int = PARTITIONS, k: int = 10, recall: float = RECALL, seed: int = 5) -> Router:
    """Partitions of a sample's neighbour graph and a classifier that finds a vector's partition.

    The classifier learns, for each vector, how its neighbours spread over the partitions. ``probes`` is the least
    number of partitions that hold the wanted share of the true neighbours of a tenth of the sample, kept aside.
    """
    rng = np.random.default_rng(seed)
    parts = max(1, min(partitions, len(x) // 64))
    if parts == 1:
        return Router(np.zeros(x.shape[1]), 1.0, np.zeros((x.shape[1], 1)), np.zeros(1), np.zeros((1, 1)), np.zeros(1), 1)
    graph = _nearest(x, x, min(DEGREE, len(x) - 1), True)
    part = balanced_parts(graph, parts, rng)
    soft = np.zeros((len(x), parts))
    for column in (*graph.T, np.arange(len(x))):
        soft[np.arange(len(x)), part[column]] += 1 / (graph.shape[1] + 1)
    held = rng.permutation(len(x))[: len(x) // 10]
    trained = np.setdiff1d(np.arange(len(x)), held)
    router = _train(x[trained], soft[trained], rng)
    home = router.scores(x).argmax(1)
    near = _nearest(x[trained], x[held], min(k, len(trained)), False)
    order = np.argsort(-router.scores(x[held]), axis=1)
    where = np.empty_like(order)
    np.put_along_axis(where, order, np.arange(parts)[None, :].repeat(len(held), 0), axis=1)
    depth = np.take_along_axis(where, home[trained[near]], axis=1)
    router.probes = next(t for t in range(1, parts + 1) if (depth < t).mean() >= recall)
    return router


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(flat), -1)


def _assigner(router: Router) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                home = router.scores(_matrix(b.column(1))).argmax(1).astype(np.int64) + 1
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(home)], ["vec_id", "v", "home"])

    return assign


def _probes(router: Router, q: np.ndarray, held: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Places of the queries and the partitions each goes to: the router's most probable, or more until they hold ``k`` others."""
    order = np.argsort(-router.scores(q), axis=1, kind="stable")
    enough = (np.cumsum(held[order], axis=1) < k + 1).sum(1) + 1
    width = np.minimum(np.maximum(router.probes, enough), order.shape[1])
    return np.repeat(np.arange(len(q)), width), np.concatenate([o[:w] for o, w in zip(order, width, strict=True)]).astype(np.int64)


def _prober(router: Router, held: np.ndarray, k: int) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    def probe(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                take, home = _probes(router, _matrix(b.column(1)), held, k)
                yield pa.RecordBatch.from_arrays([b.column(0).take(pa.array(take)), b.column(1).take(pa.array(take)), pa.array(home + 1)], ["query_id", "q", "home"])

    return probe


def _learner(partitions: int, k: int, recall: float) -> Callable[[pa.Table], pa.Table]:
    def fit(sample: pa.Table) -> pa.Table:
        sample = sample.sort_by([("hash", "ascending"), ("vec_id", "ascending")]).slice(0, SAMPLE)
        return pa.table({"home": sample["home"].slice(0, 1), "model": pa.array([pickle.dumps(learn(_matrix(sample["v"]), partitions, k, recall))])})

    return fit


def _reassigner(partitions: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def assign(rows: pa.Table, models: pa.Table) -> pa.Table:
        if not rows.num_rows:
            return pa.table({"vec_id": pa.array([], pa.int64()), "v": pa.array([], pa.list_(pa.float64())), "home": pa.array([], pa.int64())})
        part = pickle.loads(models["model"][0].as_py()).scores(_matrix(rows["v"])).argmax(1)
        return pa.table({"vec_id": rows["vec_id"], "v": rows["v"], "home": pa.array(rows["home"].to_numpy() * (partitions + 1) + part + 1)})

    return assign


def _reprober(partitions: int, k: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    def probe(queries: pa.Table, models: pa.Table) -> pa.Table:
        if not queries.num_rows:
            return pa.table({"query_id": pa.array([], pa.int64()), "q": pa.array([], pa.list_(pa.float64())), "home": pa.array([], pa.int64())})
        router, held = pickle.loads(models["model"][0].as_py()), np.zeros(partitions, np.int64)
        for child in models["held"][0].as_py():
            held[(child["home"] - 1) % (partitions + 1)] = child["rows"]
        take, part = _probes(router, _matrix(queries["q"]), held[: router.w2.shape[1]], k)
        home = queries["home"].to_numpy()[take] * (partitions + 1) + part + 1
        return pa.table({"query_id": queries["query_id"].take(pa.array(take)), "q": queries["q"].take(pa.array(take)), "home": pa.array(home)})

    return probe


def _sliced(rows: DataFrame, sizes: DataFrame, by: str) -> DataFrame:
    """``rows`` of the homes in ``sizes``, with the slice of its home that each falls in."""
    h = sizes.select(F.col("home").alias("h"), F.ceil(F.col("rows") / SLICE).alias("slices"))
    return rows.join(h, F.col("home") == F.col("h")).withColumn("slice", F.pmod(F.xxhash64(by), F.col("slices"))).drop("h", "slices")


def _spread(per_home: DataFrame, sizes: DataFrame) -> DataFrame:
    """Each row of ``per_home`` once for every slice of its home."""
    h = sizes.select(F.col("home").alias("h"), F.ceil(F.col("rows") / SLICE).alias("slices"))
    return per_home.join(h, F.col("home") == F.col("h")).withColumn("slice", F.explode(F.sequence(F.lit(0).cast("long"), F.col("slices") - 1))).drop("h", "slices")


def _sizes(homes: DataFrame) -> DataFrame:
    return cut(homes.groupBy("home").agg(F.count("*").alias("rows")))


def _split(homes: DataFrame, asked: DataFrame, sizes: DataFrame, partitions: int, k: int, recall: float, leaf: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    """One level more for the homes of over ``leaf`` rows: each learns its partitions, its rows and queries go on to those.

    Rows and queries meet their home's classifier slice by slice, so neither a large home nor the number of
    classifiers, which grows with the rows, is held by one task, broadcast or sent to the driver.
    """
    large = cut(sizes.where(F.col("rows") > leaf))
    share = large.select(F.col("home").alias("h"), (2.0 * SAMPLE / F.col("rows")).alias("share"))
    hashed = homes.withColumn("hash", F.xxhash64("vec_id", "v")).join(share, F.col("home") == F.col("h"))
    sample = hashed.where(F.pmod("hash", F.lit(1 << 30)) < F.col("share") * (1 << 30)).select("home", "hash", "vec_id", "v").distinct()
    models = cut(sample.groupBy("home").applyInArrow(_learner(partitions, k, recall), "home long, model binary"))
    large = cut(large.join(models.select("home"), "home"))
    moved = _sliced(homes, large, "vec_id").groupBy("home", "slice").cogroup(_spread(models, large).groupBy("home", "slice"))
    small = sizes.join(large.select("home"), "home", "left_anti").select(F.col("home").alias("h"))
    moved = moved.applyInArrow(_reassigner(partitions), "vec_id long, v array<double>, home long")
    rest = homes.join(small, F.col("home") == F.col("h")).drop("h")
    moved = cut(moved)
    fresh = _sizes(moved)
    parent = F.floor((F.col("home") - 1) / (partitions + 1)).cast("long")
    held = fresh.groupBy(parent.alias("h")).agg(F.collect_list(F.struct("home", "rows")).alias("held"))
    routed = _spread(models.join(held, F.col("home") == F.col("h")).drop("h"), large)
    gone = _sliced(asked, large, "query_id").groupBy("home", "slice").cogroup(routed.groupBy("home", "slice"))
    gone = gone.applyInArrow(_reprober(partitions, k), "query_id long, q array<double>, home long")
    still = asked.join(small, F.col("home") == F.col("h")).drop("h")
    kept = sizes.join(small, F.col("home") == F.col("h")).drop("h")
    return moved.unionByName(rest), cut(gone.unionByName(still)), cut(fresh.unionByName(kept))


def _searcher(k: int) -> Callable[[pa.Table, pa.Table], pa.Table]:
    empty = pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.float64())})

    def search(queries: pa.Table, rows: pa.Table) -> pa.Table:
        if not queries.num_rows or not rows.num_rows:
            return empty
        q, x = _matrix(queries["q"]), _matrix(rows["v"])
        qid, ids = queries["query_id"].to_numpy(), rows["vec_id"].to_numpy()
        norm, out = (x**2).sum(1), []
        for s in range(0, len(q), 64):
            rough = norm + (q[s : s + 64] ** 2).sum(1)[:, None] - 2 * q[s : s + 64] @ x.T
            rough[ids[None, :] == qid[s : s + 64][:, None]] = np.inf
            for i, d in enumerate(rough, s):
                at = k - 1 if len(d) > k else len(d) - 1
                limit = np.partition(d, at)[at]
                near = np.flatnonzero((d <= limit + 1e-9 * (1 + abs(limit) + norm.max())) & np.isfinite(d))
                exact = np.sqrt(((x[near] - q[i]) ** 2).sum(1))
                best = np.lexsort((ids[near], exact))[:k]
                out.append((np.full(len(best), qid[i]), ids[near][best], exact[best]))
        a, b, c = (np.concatenate(z) for z in zip(*out, strict=True))
        return pa.table({"query_id": pa.array(a, pa.int64()), "vec_id": pa.array(b, pa.int64()), "score": pa.array(c, pa.float64())})

    return search


def valid(c: Column) -> Column:
    """Vectors that take part: not null, not zero, every component finite."""
    bad = F.exists(c, lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return c.isNotNull() & F.coalesce(~bad, F.lit(False)) & F.exists(c, lambda x: x != 0)


def nearest(vectors: DataFrame, queries: Column, k: int = 10, vector: str = "embedding", partitions: int = PARTITIONS, leaf: int = LEAF) -> DataFrame:
    """Each query's ``k`` nearest rows by Euclidean distance: ``query_id, rank, vec_id, score``.

    ``vectors`` has ``vec_id`` and a vector column; ``queries`` tells which rows are queries. All other rows are
    candidates. Vectors that are null, zero or not finite, or whose length is not the most common one, take no part, nor
    do rows without an id. Rows with the query's id are never its answers; repeated rows of another id answer once each.
    Ties go to the smaller id. Distances are exact, in double precision. With fewer than ``k`` candidates all of them
    are found, for a query goes on to further partitions until they hold enough. Empty input gives no rows.

    The partitions are learned on the ``SAMPLE`` rows with the smallest hashes; every row is indexed. Partitions of over
    ``leaf`` rows are parted again in the same way, each by a sample of its own, as many times as the number of rows
    asks for, so what a query searches does not grow with the rows but for the probes of each level. Partitions are searched in slices of about ``SLICE`` rows, so a partition that a third of all rows fall in is many tasks, and each
    slice gives ``k`` rows for a query.
    """
    spark = vectors.sparkSession
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("v"), queries.alias("is_query")).where(F.col("vec_id").isNotNull() & valid(F.col("v")))
    widths = rows.groupBy(F.size("v").alias("w")).count().orderBy(F.desc("count"), "w").first()
    schema = "query_id long, rank int, vec_id long, score double"
    if widths is None:
        return spark.createDataFrame([], schema)
    rows = rows.where(F.size("v") == widths["w"])
    sample = rows.orderBy(F.xxhash64("vec_id"), "vec_id").limit(SAMPLE).select("v").toArrow()
    levels = 1 + math.ceil(math.log(max(1.0, 2 * widths["count"] / (partitions * leaf)), max(partitions, 2)))
    recall = RECALL ** (1 / levels)
    router = learn(_matrix(sample["v"]), partitions, k, recall)
    homes = cut(rows.select("vec_id", "v").mapInArrow(_assigner(router), "vec_id long, v array<double>, home long"))
    sizes = _sizes(homes)
    held = np.zeros(router.w2.shape[1], np.int64)
    for r in sizes.collect():
        held[r["home"] - 1] = r["rows"]
    asked = rows.where("is_query").select("vec_id", "v").mapInArrow(_prober(router, held, k), "query_id long, q array<double>, home long")
    for _ in range(levels - 1):
        homes, asked, sizes = _split(homes, asked, sizes, partitions, k, recall, leaf)
    index = _sliced(homes, sizes, "vec_id").groupBy("home", "slice")
    found = _spread(asked, sizes).groupBy("home", "slice").cogroup(index).applyInArrow(_searcher(k), "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")


def recall(found: DataFrame, vectors: DataFrame, queries: Column, k: int = 10, vector: str = "embedding", measured: int = MEASURED) -> float:
    """The share of the true neighbours of ``measured`` queries, those with the smallest hashes, that ``found`` holds.

    The true ones come from all rows, batch by batch, each of which gives ``k`` rows for a query. Without queries or candidates it is 1.
    """
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col(vector).cast("array<double>").alias("v"), queries.alias("is_query")).where(F.col("vec_id").isNotNull() & valid(F.col("v")))
    widths = rows.groupBy(F.size("v").alias("w")).count().orderBy(F.desc("count"), "w").first()
    if widths is None:
        return 1.0
    rows = rows.where(F.size("v") == widths["w"])
    asked = rows.where("is_query").orderBy(F.xxhash64("vec_id"), "vec_id").limit(measured).select(F.col("vec_id").alias("query_id"), F.col("v").alias("q")).toArrow()
    search = _searcher(k)

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield from search(asked, pa.Table.from_batches([b])).to_batches()

    near = rows.select("vec_id", "v").mapInArrow(scan, "query_id long, vec_id long, score double")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy("score", "vec_id"))
    true = near.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "vec_id")
    hit = found.select("query_id", "vec_id").distinct().withColumn("hit", F.lit(1))
    share = true.join(hit, ["query_id", "vec_id"], "left").agg(F.count("hit").alias("n"), F.count("*").alias("all")).first()
    return share["n"] / share["all"] if share["all"] else 1.0
