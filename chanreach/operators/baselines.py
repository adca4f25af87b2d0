"""What the windowed methods are compared with."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from chanreach.operators import maximize
from chanreach.operators.cascade import closure, coin, runs_of
from chanreach.operators.exact import MAX_ROUNDS
from chanreach.operators.network import InteractionNetwork, flatten, nodes
from chanreach.plans.storage import discard, stored


def high_degree(net: InteractionNetwork, k: int, distinct: bool = True) -> DataFrame:
    """node, degree: most out-neighbours, or with ``distinct`` off most contacts sent."""
    n = F.count_distinct("dst") if distinct else F.count(F.lit(1))
    return net.df.groupBy(F.col("src").alias("node")).agg(n.alias("degree")).orderBy(F.col("degree").desc(), "node").limit(k)


def smart_high_degree(net: InteractionNetwork, k: int, **options) -> DataFrame:
    """Greedy over out-neighbour sets (B3): the reach sets of a window of one time unit."""
    return maximize.greedy(flatten(net), k, **options)


def pagerank(
    edges: DataFrame, *, reset: float = 0.15, tol: float | None = 1e-4, max_iter: int = 100, weighted: bool = False, dangling: str = "uniform", reverse: bool = True, held: int = 4_000_000
) -> DataFrame:
    """node, rank on reversed static edges (B4): influence flows to those who are listened to. Stops at an L1 change below
    ``tol``, or after ``max_iter`` rounds with ``tol`` None. Up to ``held`` edges rounds are array operations on the driver,
    beyond they are joins, each round stored."""
    a, b = ("dst", "src") if reverse else ("src", "dst")
    w = F.col("w") if weighted else F.lit(1.0)
    e = edges.select(F.col(a).alias("from_node"), F.col(b).alias("to_node"), w.cast("double").alias("w"))
    total = e.groupBy("from_node").agg(F.sum("w").alias("out"))
    e = stored(e.join(total, "from_node").select("from_node", "to_node", (F.col("w") / F.col("out")).alias("share")), "pagerank-edges")
    names = stored(e.select(F.explode(F.array("from_node", "to_node")).alias("node")).distinct().join(total.select(F.col("from_node").alias("node"), F.lit(True).alias("sends")), "node", "left"), "pagerank-nodes")
    n = names.count()
    if not n:
        return names.select("node", F.lit(0.0).alias("rank"))
    if e.count() <= held:
        return _ranked_here(e, names, n, reset, tol, max_iter, dangling)
    ranks, new_before = names.select("node", "sends", F.lit(1.0 / n).alias("rank")), None
    for i in range(1, max_iter + 1):
        lost = ranks.where("sends is null").agg(F.coalesce(F.sum("rank"), F.lit(0.0))).first()[0] if dangling == "uniform" else 0.0
        flow = e.join(ranks, e["from_node"] == ranks["node"]).groupBy(F.col("to_node").alias("to")).agg(F.sum(F.col("share") * F.col("rank")).alias("flow"))
        new = ranks.join(flow, ranks["node"] == flow["to"], "left").select(
            "node", "sends", F.col("rank").alias("old"), (F.lit(reset / n) + F.lit(1 - reset) * (F.coalesce("flow", F.lit(0.0)) + F.lit(lost / n))).alias("rank")
        )
        new, before = stored(new, "pagerank"), new_before
        change = new.agg(F.sum(F.abs(F.col("rank") - F.col("old")))).first()[0] if tol is not None else None
        discard(before)
        new_before, ranks = new, new.select("node", "sends", "rank")
        if change is not None and change < tol:
            break
    return ranks.select("node", "rank")


def _ranked_here(e: DataFrame, names: DataFrame, n: int, reset: float, tol: float | None, max_iter: int, dangling: str) -> DataFrame:
    table, who = e.toPandas(), names.toPandas().sort_values("node")
    node = who["node"].to_numpy()
    src, dst, share = np.searchsorted(node, table["from_node"].to_numpy()), np.searchsorted(node, table["to_node"].to_numpy()), table["share"].to_numpy()
    silent = who["sends"].isna().to_numpy()
    rank = np.full(n, 1.0 / n)
    for _ in range(max_iter):
        lost = rank[silent].sum() if dangling == "uniform" else 0.0
        new = reset / n + (1 - reset) * (np.bincount(dst, weights=share * rank[src], minlength=n) + lost / n)
        change, rank = np.abs(new - rank).sum(), new
        if tol is not None and change < tol:
            break
    return names.sparkSession.createDataFrame(list(zip(node.tolist(), rank.tolist())), "node long, rank double")


def top_ranked(ranks: DataFrame, k: int, digits: int = 9) -> DataFrame:
    return ranks.orderBy(F.round("rank", digits).desc(), "node").limit(k)


def static_reach(edges: DataFrame) -> DataFrame:
    """src, dst: transitive closure of the static graph."""
    base = edges.select(F.col("src").alias("origin"), F.col("dst").alias("node"))
    return closure(edges, base, ["origin"]).select(F.col("origin").alias("src"), F.col("node").alias("dst"))


def bottom_k(edges: DataFrame, k: int, *, instances: int = 1, p: float = 1.0, seed: int = 42, covered: DataFrame | None = None) -> DataFrame:
    """node, ranks: the k smallest ranks in [0, 1) among (node, instance) pairs reachable in live-edge instances (B5), or among
    those that are not ``covered`` (run, node).

    Ranks flow against the edges; a round keeps k per node and instance, and only nodes that changed send again. A node
    reaches itself. The k smallest over instances are the sketch."""
    live = runs_of(edges.select("src", "dst").distinct(), instances)
    live = stored(live if p >= 1 else live.where(coin(seed, "src", "dst", "run") < p), "sketch-edges")
    every = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    own = runs_of(every, instances).withColumn("rank", coin(seed + 1, "node", "run"))
    none = F.array().cast("array<double>")
    ranks = F.array("rank")
    if covered is not None:
        own = own.join(covered.select("run", "node", F.lit(True).alias("gone")), ["run", "node"], "left")
        ranks = F.when(F.col("gone"), none).otherwise(ranks)
    smallest = F.slice(F.array_sort(F.array_distinct(F.flatten(F.collect_list("ranks")))), 1, k)
    state = stored(own.select("run", "node", ranks.alias("ranks")), "sketch")
    changed = state
    for _ in range(MAX_ROUNDS):
        # the smallest ranks that a hub's out-neighbours send it, one row a rank, cut to k by a window
        sent = live.join(changed.withColumnRenamed("node", "dst"), ["run", "dst"]).select("run", F.col("src").alias("node"), F.explode("ranks").alias("rank")).distinct()
        top = sent.withColumn("i", F.row_number().over(Window.partitionBy("run", "node").orderBy("rank"))).where(F.col("i") <= k)
        sent = top.groupBy("run", "node").agg(F.array_sort(F.collect_list("rank")).alias("ranks"))
        both = state.join(sent.withColumnRenamed("ranks", "more"), ["run", "node"], "left")
        merged = F.slice(F.array_sort(F.array_distinct(F.concat("ranks", F.coalesce("more", none)))), 1, k)
        new = stored(both.select("run", "node", merged.alias("ranks"), (merged != F.col("ranks")).alias("changed")), "sketch")
        state, changed = new.select("run", "node", "ranks"), new.where("changed").select("run", "node", "ranks")
        if changed.isEmpty():
            break
    else:
        raise RuntimeError("the sketches did not settle")
    return state.groupBy("node").agg(smallest.alias("ranks"))


def bottom_k_estimate(sketches: DataFrame, k: int, instances: int) -> DataFrame:
    """node, est: mean reach over instances, from the k-th smallest rank; exact below k."""
    n = F.size("ranks")
    est = F.when(n < k, n.cast("double")).otherwise((k - 1) / F.element_at("ranks", k))
    return sketches.select("node", (est / instances).alias("est"))


def static_sketch(net: InteractionNetwork, seeds: int, *, sketch: int = 64, instances: int = 16, p: float = 0.5, seed: int = 42, held: int = 12_000_000) -> DataFrame:
    """Seeds by residual sketches of the static graph (B5). The node whose sketch promises most is picked; all that it reaches in
    each instance is covered and counted exactly for it; and the sketches go on over what is not covered: covered ranks make
    room for higher ones, so a set that overlaps an earlier pick keeps its worth.

    Up to ``held`` live edges the ranks are searched on the driver in rising order, each backwards through its instance, until
    one node has a full sketch - it is the one that promises most. Beyond, sketches are built by joins after each pick."""
    edges = stored(flatten(net), "sketch-flat")
    live = runs_of(edges, instances)
    live = stored(live if p >= 1 else live.where(coin(seed, "src", "dst", "run") < p), "sketch-live")
    every = edges.select(F.explode(F.array("src", "dst")).alias("node")).distinct()
    pick = _residual_here if live.count() <= held else _residual_there
    rows = pick(edges, live, every, seeds, sketch, instances, p, seed)
    discard(edges, live)
    return net.df.sparkSession.createDataFrame(rows, maximize.SEEDS)


def _residual_there(edges, live, every, seeds, sketch, instances, p, seed) -> list[tuple]:
    spark, rows, covered, total = edges.sparkSession, [], None, 0.0
    for pos in range(1, seeds + 1):
        ranks = bottom_k(edges, sketch, instances=instances, p=p, seed=seed, covered=covered)
        gains = bottom_k_estimate(ranks, sketch, instances).where("est > 0")
        best = gains.select("node", F.round("est", 9).alias("est")).orderBy(F.col("est").desc(), "node").limit(1).collect()
        if not best:
            break
        node = int(best[0]["node"])
        reached = closure(live, runs_of(spark.createDataFrame([(node,)], "node long"), instances), ["run"]).select("run", "node")
        new = reached if covered is None else reached.join(covered, ["run", "node"], "left_anti")
        gain = new.count() / instances
        covered = stored(reached if covered is None else covered.unionByName(new), "sketch-covered")
        total += gain
        rows.append((pos, node, gain, total))
    return rows


class _Instance:
    """A live-edge graph as arrays, searched level by level."""

    def __init__(self, n: int, src: np.ndarray, dst: np.ndarray):
        self.out, self.into = self._lists(n, src, dst), self._lists(n, dst, src)
        self.seen = np.zeros(n, dtype=bool)

    @staticmethod
    def _lists(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return np.concatenate([[0], np.cumsum(np.bincount(a, minlength=n))]), b[np.argsort(a, kind="stable")].astype(np.int32)

    def search(self, start: int, lists: tuple[np.ndarray, np.ndarray]) -> np.ndarray:
        first, to = lists
        front, found = np.array([start]), [np.array([start])]
        self.seen[start] = True
        while len(front):
            lo, n = first[front], first[front + 1] - first[front]
            total = int(n.sum())
            if not total:
                break
            at = np.repeat(lo - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(total)
            front = np.unique(to[at[~self.seen[to[at]]]])
            self.seen[front] = True
            found.append(front)
        out = np.concatenate(found)
        self.seen[out] = False
        return out


def _residual_here(edges, live, every, seeds, sketch, instances, p, seed) -> list[tuple]:
    ranked = runs_of(every, instances).select("node", "run", coin(seed + 1, "node", "run").alias("rank")).toPandas().sort_values(["rank", "node", "run"])
    names = np.unique(ranked["node"].to_numpy())
    table = live.select("run", "src", "dst").toPandas()
    run, src, dst = table["run"].to_numpy(), np.searchsorted(names, table["src"].to_numpy()), np.searchsorted(names, table["dst"].to_numpy())
    graphs = [_Instance(len(names), src[run == r], dst[run == r]) for r in range(1, instances + 1)]
    node_of, run_of = np.searchsorted(names, ranked["node"].to_numpy()).tolist(), (ranked["run"].to_numpy() - 1).tolist()
    covered = np.zeros((instances, len(names)), dtype=bool)
    count = np.zeros(len(names), dtype=np.int64)  # uncovered ranks up to the present one that each node reaches
    holders: dict[tuple[int, int], np.ndarray] = {}
    rows, total, at = [], 0.0, 0
    while len(rows) < seeds:
        while at < len(node_of) and count.max(initial=0) < sketch:
            x, r = node_of[at], run_of[at]
            at += 1
            if not covered[r, x]:
                holders[x, r] = above = graphs[r].search(x, graphs[r].into)
                count[above] += 1
        best = int(count.argmax()) if len(count) else 0
        if not len(count) or count[best] <= 0:
            break
        gain = 0
        for r, graph in enumerate(graphs):
            reached = graph.search(best, graph.out)
            new = reached[~covered[r, reached]]
            covered[r, new] = True
            gain += len(new)
            for x in new.tolist():
                above = holders.pop((x, r), None)
                if above is not None:
                    count[above] -= 1
        total += gain / instances
        rows.append((len(rows) + 1, int(names[best]), gain / instances, total))
    return rows


def delay_graph(net: InteractionNetwork, reduce: str = "min") -> DataFrame:
    """src, dst, w: time since the source first sent (B6); repeated edges reduced, or all kept. First times come from an
    aggregate and a join, so a busy sender's contacts are not gathered."""
    first = net.df.groupBy("src").agg(F.min("t").alias("first"))
    w = net.df.join(first, "src").select("src", "dst", (F.col("t") - F.col("first")).alias("w"))
    if reduce == "all":
        return w
    return w.groupBy("src", "dst").agg((F.min("w") if reduce == "min" else F.avg("w")).alias("w"))


#: Edges within the horizon that every task may hold for ``delay_reach``.
HELD_EDGES = 2_000_000


def delay_reach(graph: DataFrame, horizon: float, sources: DataFrame | None = None, keys: list[str] = (), *, held: int = HELD_EDGES) -> DataFrame:
    """keys..., src, dst, delay: nodes whose shortest total delay is at most ``horizon`` (B6a). ``keys`` are columns of the graph,
    such as a sample number. Without them, up to ``held`` edges no longer than the horizon go to every task, which follows its
    own sources; else by rounds of relaxation as joins, where only improved rows go on."""
    keys = list(keys)
    e = stored(graph.select(*keys, "src", "dst", "w").where(F.col("w") <= horizon), "delay-edges")
    first = e if sources is None else e.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi")
    if not keys and e.count() <= held:
        return _delays_near(e, first.select("src").distinct(), horizon)
    known = stored(first.groupBy(*keys, "src", "dst").agg(F.min("w").alias("delay")).withColumn("gen", F.lit(0)), "delay")
    full = [*keys, "src", "dst"]
    older = None
    for gen in range(1, MAX_ROUNDS):
        delta = known.where(F.col("gen") == gen - 1)
        if delta.isEmpty():
            break
        hop = delta.withColumnRenamed("dst", "mid").join(e.select(*keys, F.col("src").alias("mid"), F.col("dst").alias("to"), "w"), [*keys, "mid"])
        new = hop.where(F.col("delay") + F.col("w") <= horizon).select(*keys, "src", F.col("to").alias("dst"), (F.col("delay") + F.col("w")).alias("delay"), F.lit(gen).alias("gen"))
        best = known.unionByName(new).groupBy(*full).agg(F.min(F.struct("delay", "gen")).alias("m"))
        new = stored(best.select(*full, F.col("m.delay").alias("delay"), F.col("m.gen").alias("gen")), "delay")
        discard(older)
        older, known = known, new
    else:
        raise RuntimeError("the delays did not settle")
    discard(older, e)
    return known.drop("gen")


def _delays_near(edges: DataFrame, sources: DataFrame, horizon: float) -> DataFrame:
    """The same with all edges in each task: blocks of sources are relaxed together, from what improved last."""
    spark = edges.sparkSession
    table = edges.toArrow()
    u, v, w = (table.column(c).to_numpy() for c in ("src", "dst", "w"))
    names = np.unique(np.concatenate([u, v]))
    u, v = np.searchsorted(names, u), np.searchsorted(names, v)
    order = np.argsort(u, kind="stable")
    graph = spark.sparkContext.broadcast((names, np.searchsorted(u[order], np.arange(len(names) + 1)), v[order].astype(np.int32), w[order]))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        names, starts, to, w = graph.value
        n = len(names)
        for pdf in batches:
            all_ = np.searchsorted(names, pdf["src"].to_numpy())
            size = max(1, min(256, (1 << 22) // max(1, n)))
            for i in range(0, len(all_), size):
                block = all_[i : i + size]
                for at, delay in _relaxed(block, starts, to, w, horizon, n):
                    yield pd.DataFrame({"src": names[block[at // n]], "dst": names[at % n], "delay": delay})

    parts = spark.sparkContext.defaultParallelism * 4
    kind = dict(edges.dtypes)
    return sources.repartition(parts, "src").mapInPandas(run, f"src {kind['src']}, dst {kind['dst']}, delay {kind['w']}")


def _relaxed(block: np.ndarray, starts: np.ndarray, to: np.ndarray, w: np.ndarray, horizon: float, n: int, rows: int = 500_000) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(place in the block * n + node, delay) of all that the block's sources reach, in parts."""
    never = np.inf if w.dtype.kind == "f" else np.iinfo(w.dtype).max
    d = np.full(len(block) * n, never, dtype=w.dtype)
    row, node, so_far = np.arange(len(block)), block, np.zeros(len(block), dtype=w.dtype)
    while len(node):
        many = starts[node + 1] - starts[node]
        edge = np.arange(many.sum()) + np.repeat(starts[node] - np.cumsum(many) + many, many)
        key, delay = np.repeat(row, many) * n + to[edge], np.repeat(so_far, many) + w[edge]
        good = (delay <= horizon) & (delay < d[key])
        key, delay = key[good], delay[good]
        np.minimum.at(d, key, delay)
        key = np.unique(key)
        row, node, so_far = key // n, key % n, d[key]
    at = np.flatnonzero(d != never)
    for i in range(0, len(at), rows):
        yield at[i : i + rows], d[at[i : i + rows]]


def least_labels(graph: DataFrame, horizon: float, all_nodes: DataFrame, samples: int, labels: int, seed: int) -> DataFrame:
    """node, run, label, x: the least exponential label among the nodes within the horizon of each node, itself included.

    Labels flow against the edges. A node keeps of (label, distance) pairs those that no smaller label at no larger distance
    beats - about the logarithm of the nodes within reach - and only new ones flow on, so no list of reachable pairs is made."""
    e = stored(graph.select("run", F.col("src").alias("node"), F.col("dst").alias("via"), "w").where(F.col("w") <= horizon), "ct-edges")
    keys = ["run", "label", "node"]
    own = runs_of(all_nodes.select("node"), samples).withColumn("label", F.explode(F.sequence(F.lit(1), F.lit(labels))))
    own = own.select(*keys, (-F.log(F.greatest(F.lit(1.0) - coin(seed + 1, "node", "label"), F.lit(1e-18)))).alias("x"), F.lit(0.0).alias("d"), F.lit(0).alias("gen"))
    order = Window.partitionBy(*keys).orderBy("x", "d", "gen")
    before = F.min("d").over(order.rowsBetween(Window.unboundedPreceding, -1))

    def pruned(f: DataFrame) -> DataFrame:
        return f.withColumn("best", before).where(F.col("best").isNull() | (F.col("d") < F.col("best"))).drop("best")

    known, older = stored(own, "ct-round"), None
    for gen in range(1, MAX_ROUNDS):
        delta = known.where(F.col("gen") == gen - 1)
        if delta.isEmpty():
            break
        hop = e.join(delta.withColumnRenamed("node", "via"), ["run", "via"]).where(F.col("d") + F.col("w") <= horizon)
        new = hop.select(*keys, "x", (F.col("d") + F.col("w")).alias("d"), F.lit(gen).alias("gen"))
        new = stored(pruned(known.unionByName(new)), "ct-round")
        discard(older)
        older, known = known, new
    else:
        raise RuntimeError("the labels did not settle")
    least = stored(known.groupBy("node", "run", "label").agg(F.min("x").alias("x")), "ct-labels")
    discard(older, known, e)
    return least


def _least_here(drawn: DataFrame, horizon: float, all_nodes: DataFrame, samples: int, labels: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """The same as array[node, run, label], from all distances of each sample."""
    spark = drawn.sparkSession
    node = np.sort(all_nodes.toPandas()["node"].to_numpy())
    numbers = spark.createDataFrame([(x,) for x in node.tolist()], "node long").withColumn("label", F.explode(F.sequence(F.lit(1), F.lit(labels))))
    drawn_labels = numbers.select("node", "label", (-F.log(F.greatest(F.lit(1.0) - coin(seed + 1, "node", "label"), F.lit(1e-18)))).alias("x")).toPandas()
    n = len(node)
    x = np.zeros((labels, n))
    x[drawn_labels["label"].to_numpy() - 1, np.searchsorted(node, drawn_labels["node"].to_numpy())] = drawn_labels["x"].to_numpy()
    table = drawn.where(F.col("w") <= horizon).select("run", "src", "dst", "w").toPandas()
    out = np.zeros((n, samples, labels))
    for r in range(1, samples + 1):
        own = table[table["run"] == r]
        u, v, w = np.searchsorted(node, own["src"].to_numpy()), np.searchsorted(node, own["dst"].to_numpy()), own["w"].to_numpy(dtype=float)
        order = np.argsort(u, kind="stable")
        u, v, w = u[order], v[order], w[order]
        heads, starts = np.unique(u, return_index=True)
        d = np.full((n, n), np.inf)
        np.fill_diagonal(d, 0.0)
        while len(u):
            # a sender's distances from those of its receivers, some senders at a time
            before = d[heads].copy()
            for i in range(0, len(heads), 64):
                lo, hi = starts[i], starts[i + 64] if i + 64 < len(heads) else len(u)
                found = np.minimum.reduceat(w[lo:hi, None] + d[v[lo:hi]], starts[i : i + 64] - lo, axis=0)
                d[heads[i : i + 64]] = np.minimum(d[heads[i : i + 64]], found)
            if (d[heads] >= before).all():
                break
        near = d <= horizon
        for k in range(labels):
            rank = np.argsort(x[k], kind="stable")
            # the first column in order of labels that is near
            out[:, r - 1, k] = x[k][rank[near[:, rank].argmax(1)]]
    return node, out


def continuous_time(
    net: InteractionNetwork, horizon: float, seeds: int, *, samples: int = 8, labels: int = 16, delay: str = "exponential", seed: int = 42, pad: bool = False, held: int = 8_000_000
) -> DataFrame:
    """Seeds by expected spread within a horizon (B6b): per sample delays are drawn (exponential with the edge's delay as mean,
    or fixed), exponential labels flow to everyone they are reached from, and (labels - 1) / sum of smallest labels estimates
    the size of a union; the union of seeds is the smaller label of each. Where all pairs of nodes and all labels are at most
    ``held``, distances and picks are array operations on the driver; beyond, labels flow by joins. ``pad`` goes on with the
    largest of the rest where estimates promise nothing more."""
    graph = delay_graph(net)
    if delay == "fixed":
        samples = 1
    drawn = runs_of(graph, samples)
    if delay == "exponential":
        drawn = drawn.withColumn("w", -F.log(F.greatest(F.lit(1.0) - coin(seed, "src", "dst", "run"), F.lit(1e-18))) * F.col("w"))
    every = stored(nodes(net), "ct-nodes")
    n = every.count()
    if n * samples * labels <= held and n * n <= held and n * graph.count() <= 50 * held:
        rows = _labelled_here(*_least_here(drawn, horizon, every, samples, labels, seed), seeds, labels, pad)
        discard(every)
        return net.df.sparkSession.createDataFrame(rows, maximize.SEEDS)
    least = least_labels(drawn, horizon, every, samples, labels, seed)
    rows = _labelled_there(least, seeds, samples, labels)
    if pad and len(rows) < seeds:
        sizes = least.groupBy("node", "run").agg(((labels - 1) / F.sum("x")).alias("size")).groupBy("node").agg(F.avg("size").alias("size"))
        rest = sizes.where(~F.col("node").isin([r[1] for r in rows])) if rows else sizes
        more = rest.orderBy(F.round("size", 6).desc(), "node").limit(seeds - len(rows)).collect()
        total = rows[-1][3] if rows else 0.0
        rows += [(len(rows) + i + 1, int(r["node"]), 0.0, total) for i, r in enumerate(more)]
    discard(least)
    return net.df.sparkSession.createDataFrame(rows, maximize.SEEDS)


def _labelled_here(names: np.ndarray, x: np.ndarray, seeds: int, labels: int, pad: bool) -> list[tuple]:
    alone = np.round(((labels - 1) / x.sum(2)).mean(1), 6) if len(names) else np.zeros(0)
    have, before, rows, free = np.full(x.shape[1:], np.inf), 0.0, [], np.ones(len(names), dtype=bool)
    while len(rows) < seeds and free.any():
        size = np.round(((labels - 1) / np.minimum(x, have).sum(2)).mean(1), 6)
        best = int(np.lexsort((names, -np.where(free, size, -1.0)))[0])
        if size[best] - before <= 0:
            break
        free[best], have = False, np.minimum(have, x[best])
        rows.append((len(rows) + 1, int(names[best]), float(size[best] - before), float(size[best])))
        before = size[best]
    if pad:
        order = np.lexsort((names, -alone))
        for i in order[free[order]][: seeds - len(rows)].tolist():
            rows.append((len(rows) + 1, int(names[i]), 0.0, float(before)))
    return rows


def _labelled_there(least: DataFrame, seeds: int, samples: int, labels: int) -> list[tuple]:
    covered, rows, chosen, before = None, [], [], 0.0
    for pos in range(1, seeds + 1):
        own = least.where(~F.col("node").isin(chosen)) if chosen else least
        if covered is not None:
            # samples x labels rows
            own = own.join(F.broadcast(covered), ["run", "label"]).select("node", "run", "label", F.least("x", "had").alias("x"))
        sizes = own.groupBy("node", "run").agg(((labels - 1) / F.sum("x")).alias("size")).groupBy("node").agg(F.avg("size").alias("size"))
        best = sizes.select("node", F.round("size", 6).alias("size")).orderBy(F.col("size").desc(), "node").limit(1).collect()
        if not best or best[0]["size"] - before <= 0:
            break
        node, size = best[0]["node"], best[0]["size"]
        chosen.append(node)
        mine = least.where(F.col("node") == node).select("run", "label", F.col("x").alias("had"))
        covered, old = mine if covered is None else covered.join(mine.withColumnRenamed("had", "new"), ["run", "label"]).select("run", "label", F.least("had", "new").alias("had")), covered
        covered = stored(covered, "ct-covered")
        discard(old)
        rows.append((pos, int(node), float(size - before), float(size)))
        before = size
    return rows


def random_seeds(all_nodes: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """k nodes in the order of a digest."""
    return all_nodes.orderBy(F.md5(F.concat_ws("|", F.col("node").cast("string"), F.lit(str(seed))).cast("binary")), "node").limit(k)

