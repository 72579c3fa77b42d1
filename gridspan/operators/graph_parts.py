"""Structure-aware vertex partitioners: graph cut, hypergraph connectivity, two constraints.

A multilevel scheme on DataFrames. Coarsening clusters vertices by label propagation under a size
limit, for as many levels as the driver's bounds ask for; the coarsest graph gets its parts on the
driver, or on the executors where clustering stalls above these bounds; labels are then projected
back and refined by rounds of moves. In a round only vertices of even mix may move, so neighbours
don't swap places. Moves into a part are admitted in the order of their gain until its
free capacity is used: exactly by a running sum, or by a histogram of gains per part, whose size
doesn't grow with the graph. All rounds are deterministic.

Graphs whose vertices the driver can number (``packed.HELD``) go through the same scheme on packed
rows, where a round reads 4 bytes an entry and exchanges none; larger ones by joins, as above.
"""

from __future__ import annotations

import heapq

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.mixing import bin_of, mix
from ..session import materialize
from . import packed

#: Vertices and edges of the coarsest graph that the driver takes at most.
DRIVER_ROWS, DRIVER_EDGES = 20_000, 2_000_000
BUCKETS = 64


def vertex_weights(vertices: DataFrame, weights: str = "nnz") -> DataFrame:
    """i, w: one weight (nonzeros or rows), or both for ``multi``."""
    one, nnz = F.lit(1.0), F.greatest(F.col("nnz"), F.lit(1)).cast("double")
    chosen = {"rows": F.array(one), "nnz": F.array(nnz), "multi": F.array(one, nnz)}[weights]
    return vertices.select("i", chosen.alias("w"))


def _sum_weights(k: int) -> list[Column]:
    return [F.sum(F.get("w", F.lit(c))).alias(f"w{c}") for c in range(k)]


def neighbour_labels(entries: DataFrame, labels: DataFrame) -> DataFrame:
    """i, label, links: edge weight of each vertex to each label around it; hubs shrink by partial sums."""
    near = labels.select(F.col("i").alias("j"), "label")
    return entries.join(near, "j").groupBy("i", "label").agg(F.sum("v").alias("links"))


def proposals(score: DataFrame, labels: DataFrame, turn: int, least_gain: float = 0.0) -> DataFrame:
    """i, label (now), target, gain, w: each vertex's best other label, if it gains and may move this turn."""
    met = score.withColumnRenamed("label", "target").join(labels, "i")
    best = F.max(F.when(F.col("target") != F.col("label"), F.struct("links", (-F.col("target")).alias("order"))))
    stay = F.max(F.when(F.col("target") == F.col("label"), F.col("links")))
    per = met.groupBy("i").agg(best.alias("b"), stay.alias("stay"), F.first("label").alias("label"), F.first("w").alias("w"))
    gain = F.col("b.links") - F.coalesce("stay", F.lit(0.0))
    out = per.where("b is not null").select("i", "label", (-F.col("b.order")).alias("target"), gain.alias("gain"), "w")
    return out.where((F.col("gain") > least_gain) & (mix(F.col("i"), turn) % 2 == 0))


def admit_exact(moves: DataFrame, used: DataFrame, limits: list[float]) -> DataFrame:
    """Moves whose running weight, by gain and id, stays within the target's free capacity."""
    order = Window.partitionBy("target").orderBy(F.desc("gain"), "i").rowsBetween(Window.unboundedPreceding, 0)
    met = moves.join(used.withColumnRenamed("label", "target"), "target", "left")
    fine = F.lit(True)
    for c, limit in enumerate(limits):
        met = met.withColumn(f"run{c}", F.sum(F.get("w", F.lit(c))).over(order))
        fine = fine & (F.col(f"run{c}") + F.coalesce(f"w{c}", F.lit(0.0)) <= limit)
    return met.where(fine).select("i", "target")


def admit_histogram(moves: DataFrame, used: DataFrame, limits: list[float], turn: int) -> DataFrame:
    """The same by buckets of gains: whole buckets while they fit, then a hashed share of the next one."""
    bucket = F.least(F.floor(F.log2(1 + F.abs("gain")) * 4), F.lit(BUCKETS // 2 - 1)) * F.signum("gain")
    moves = moves.withColumn("bucket", bucket.cast("int"))
    k = len(limits)
    per = moves.groupBy("target", "bucket").agg(*_sum_weights(k))
    order = Window.partitionBy("target").orderBy(F.desc("bucket")).rowsBetween(Window.unboundedPreceding, 0)  # at most BUCKETS rows a target
    free = used.select(F.col("label").alias("target"), *[F.col(f"w{c}").alias(f"u{c}") for c in range(k)])
    per = per.join(free, "target", "left")
    share = F.lit(1.0)
    for c, limit in enumerate(limits):
        room = F.lit(limit) - F.coalesce(f"u{c}", F.lit(0.0)) - (F.sum(f"w{c}").over(order) - F.col(f"w{c}"))
        share = F.least(share, room / F.greatest(F.col(f"w{c}"), F.lit(1e-9)))
    per = per.select("target", "bucket", share.alias("share")).where("share > 0")
    drawn = mix(F.col("i"), turn + 101) / F.lit(float(2**31))
    return moves.join(per, ["target", "bucket"]).where(drawn < F.col("share")).select("i", "target")


def apply_moves(labels: DataFrame, moves: DataFrame) -> DataFrame:
    return labels.join(moves, "i", "left").select("i", F.coalesce("target", "label").alias("label"), "w")


def load(labels: DataFrame, k: int) -> DataFrame:
    return labels.groupBy("label").agg(*_sum_weights(k))


def refine_round(entries: DataFrame, labels: DataFrame, limits: list[float], turn: int, exact: bool = False, score: DataFrame | None = None, least_gain: float = 0.0) -> DataFrame:
    """One round of moves; labels: i, label, w. ``score`` replaces the links for other objectives."""
    score = neighbour_labels(entries, labels) if score is None else score
    moves = proposals(score, labels, turn, least_gain)
    used = load(labels, len(limits))
    taken = admit_exact(moves, used, limits) if exact else admit_histogram(moves, used, limits, turn)
    return apply_moves(labels, taken)


def contract(entries: DataFrame, labels: DataFrame, k: int) -> tuple[DataFrame, DataFrame]:
    """(entries between clusters, cluster weights): parallel edges add up, inner edges go."""
    a, b = labels.select("i", F.col("label").alias("a")), labels.select(F.col("i").alias("j"), F.col("label").alias("b"))
    coarse = entries.join(a, "i").join(b, "j").where("a <> b").groupBy(F.col("a").alias("i"), F.col("b").alias("j")).agg(F.sum("v").alias("v"))
    weight = labels.groupBy(F.col("label").alias("i")).agg(F.array(*[F.sum(F.get("w", F.lit(c))) for c in range(k)]).alias("w"))
    return coarse, weight


def initial_parts(ids: np.ndarray, w: np.ndarray, src: np.ndarray, dst: np.ndarray, v: np.ndarray, p: int, limits: list[float]) -> np.ndarray:
    """Greedy growth of p parts, then sweeps of moves; on the coarsest graph only."""
    n = len(ids)
    order = np.argsort(src, kind="stable")
    src, dst, v = src[order], dst[order], v[order]
    first = np.searchsorted(src, np.arange(n + 1))
    part = np.full(n, -1)
    used = np.zeros((p, w.shape[1]))
    limit = np.array(limits)
    goal = w.sum(axis=0) / p
    heavy = iter(np.argsort(-w.max(axis=1), kind="stable").tolist())
    for q in range(p):
        near: list[tuple[float, int]] = []
        pull: dict[int, float] = {}
        while (used[q] < goal).all():
            u = -1
            while near and u < 0:
                g, k = heapq.heappop(near)
                if part[k] < 0 and -g == pull.get(k) and (used[q] + w[k] <= limit).all():
                    u = k
            if u < 0:
                u = next((k for k in heavy if part[k] < 0), -1)
                if u < 0:
                    break
            part[u] = q
            used[q] += w[u]
            for e in range(first[u], first[u + 1]):
                k = int(dst[e])
                if part[k] < 0:
                    pull[k] = pull.get(k, 0.0) + float(v[e])
                    heapq.heappush(near, (-pull[k], k))
    for u in np.flatnonzero(part < 0).tolist():
        q = int(np.argmin((used / goal).max(axis=1)))
        part[u] = q
        used[q] += w[u]
    for _ in range(6):
        moved = 0
        for u in range(n):
            links = np.bincount(part[dst[first[u] : first[u + 1]]], v[first[u] : first[u + 1]], p)
            links[((used + w[u]) > limit).any(axis=1) & (np.arange(p) != part[u])] = -1
            q = int(np.argmax(links))
            over = (used[part[u]] > limit).any()
            if q != part[u] and (links[q] > links[part[u]] or (over and links[q] >= 0)):
                used[part[u]] -= w[u]
                used[q] += w[u]
                part[u] = q
                moved += 1
        if not moved:
            break
    return part


def grown_parts(entries: DataFrame, weight: DataFrame, p: int, limits: list[float]) -> DataFrame:
    """i, label of a graph of any size: the p heaviest vertices grow by rounds of admitted neighbours.

    A vertex joins the open part that it has most links with; what no open part reaches is spread by
    free room.
    """
    spark, k = entries.sparkSession, len(limits)
    heavy = weight.orderBy(F.desc(F.array_max("w")), "i").limit(p).select("i").collect()  # p rows
    seeds = spark.createDataFrame([(r["i"], q) for q, r in enumerate(heavy)], "i LONG, label LONG")
    labels = materialize(weight.join(seeds, "i").select("i", "label", "w"), "grown")
    turn = 0
    while True:
        used = {q: [0.0] * k for q in range(p)} | {r["label"]: [r[f"w{c}"] for c in range(k)] for r in load(labels, k).collect()}  # p rows
        room = {q: max(0.0, min(1 - u / limit for u, limit in zip(used[q], limits, strict=True))) for q in range(p)}
        rest = weight.join(labels.select("i"), "i", "left_anti")
        score = neighbour_labels(entries, labels).where(F.col("label").isin([q for q in room if room[q] > 0]))
        best = score.join(rest, "i").groupBy("i").agg(F.max(F.struct("links", (-F.col("label")).alias("order"))).alias("b"), F.first("w").alias("w"))
        moves = best.select("i", (-F.col("b.order")).alias("target"), F.col("b.links").alias("gain"), "w")
        taken = admit_histogram(moves, load(labels, k), limits, 600 + turn)
        fresh = materialize(taken.join(weight, "i").select("i", F.col("target").alias("label"), "w"), "grown")
        if fresh.isEmpty():
            break
        labels, turn = materialize(labels.unionByName(fresh), "grown"), turn + 1
    steps = np.cumsum([room[q] for q in range(p)] if any(room.values()) else [1.0] * p)
    bounds = F.array(*[F.lit(float(x)) for x in steps[:-1] / steps[-1]]) if p > 1 else F.array().cast("array<double>")
    drawn = mix(F.col("i"), 7) / F.lit(float(2**31))
    spread = rest.select("i", F.size(F.filter(bounds, lambda x: x <= drawn)).cast("long").alias("label"))
    return labels.select("i", "label").unionByName(spread)


def fits_driver(n: int, entries: DataFrame) -> bool:
    return n <= DRIVER_ROWS and entries.count() <= DRIVER_EDGES


def _arrays(weight: DataFrame, entries: DataFrame, k: int) -> tuple[np.ndarray, ...]:
    """ids, weights, ends and values of a graph as flat arrays: no row is an object on the driver."""
    vert = weight.select("i", *[F.get("w", F.lit(c)).alias(f"w{c}") for c in range(k)]).toArrow()
    ids = vert["i"].to_numpy()
    order = np.argsort(ids)
    ids, w = ids[order], np.stack([vert[f"w{c}"].to_numpy() for c in range(k)], axis=1)[order]
    # the order of the rows is that of tasks, and pulls are sums of whole numbers: equal in any order
    edges = entries.select("i", "j", "v").toArrow()
    ends = [np.searchsorted(ids, edges[c].to_numpy()).astype(np.int32) for c in ("i", "j")]
    v = edges["v"].to_numpy()
    del edges
    order = np.lexsort((ends[1], ends[0]))
    return ids, w, ends[0][order], ends[1][order], v[order]


def _coarsest(entries: DataFrame, weight: DataFrame, p: int, limits: list[float]) -> DataFrame:
    """i, label of the coarsest graph: on the driver if it is small enough, else grown by rounds on the executors."""
    spark = entries.sparkSession
    if not fits_driver(weight.count(), entries):
        return grown_parts(entries, weight, p, limits)
    ids, w, src, dst, v = _arrays(weight, entries, len(limits))
    part = initial_parts(ids, w, src, dst, v, p, limits)
    return spark.createDataFrame([(int(i), int(q)) for i, q in zip(ids, part, strict=True)], "i LONG, label LONG")


def graph_parts(vertices: DataFrame, entries: DataFrame, p: int, weights: str = "nnz", tol: float | list[float] = 0.05, levels: int = 3, rounds: int = 3, graph: packed.Packed | None = None) -> DataFrame:
    """i, part: few cut edges, each part within (1 + tol) of the mean weight (of both weights for ``multi``).

    Coarsening goes on for ``levels`` levels, and beyond them until the driver can hold the coarsest
    graph; where clusters no longer grow before that, its parts are grown on the executors.
    A vertex heavier than that limit can't be balanced by any 1D map and is left where it is.
    ``graph``: the entries, where they are packed already.
    """
    if packed.held(vertices.count(), p):
        return _held_parts(vertices, entries, p, weights, tol, levels, rounds, graph)
    k = 2 if weights == "multi" else 1
    tols = [tol] * k if isinstance(tol, float) else tol
    weight = materialize(vertex_weights(vertices, weights), "weights")
    total = weight.agg(*[F.sum(F.get("w", F.lit(c))) for c in range(k)]).first()
    limits = [(1 + t) * (total[c] or 1.0) / p for c, t in enumerate(tols)]
    edges = materialize(entries.where("i <> j").groupBy("i", "j").agg(F.lit(1.0).alias("v")), "edges")
    graphs = [(edges, weight)]
    maps: list[DataFrame] = []
    small = [min(limits[c] / 4, 16 * (total[c] or 1.0) / max(p * 40, 1)) for c in range(k)]
    level = 0
    while True:
        e, w = graphs[-1]
        n = w.count()
        if (level >= levels or n <= max(30 * p, 600)) and fits_driver(n, e):
            break
        labels = w.select("i", F.col("i").alias("label"), "w")
        for r in range(2):
            labels = materialize(refine_round(e, labels, small, 1000 * level + r), "cluster")
        coarse, cw = contract(e, labels, k)
        coarse, cw = materialize(coarse, "coarse"), materialize(cw, "coarse")
        maps.append(labels.select("i", F.col("label").alias("up")))
        graphs.append((coarse, cw))
        level += 1
        if cw.count() > 0.95 * n:
            break
    e, w = graphs[-1]
    parts = _coarsest(e, w, p, limits)
    for level in range(len(maps), -1, -1):
        e, w = graphs[level]
        if level < len(maps):
            parts = maps[level].join(parts.select(F.col("i").alias("up"), "label"), "up").select("i", "label")
        labels = materialize(parts.join(w, "i").select("i", "label", "w"), "parts")
        for r in range(rounds):
            labels = materialize(refine_round(e, labels, limits, 5000 + 100 * level + r), "parts")
        parts = labels.select("i", "label")
    labels = rebalance(edges, labels, p, limits)
    return labels.select("i", F.col("label").cast("int").alias("part"))


def _held_weights(vertices: DataFrame, weights: str) -> tuple[np.ndarray, np.ndarray]:
    """Sorted ids and weights as flat arrays."""
    k = 2 if weights == "multi" else 1
    table = vertex_weights(vertices, weights).select("i", *[F.get("w", F.lit(c)).alias(f"w{c}") for c in range(k)]).toArrow()
    ids = table["i"].to_numpy()
    order = np.argsort(ids)
    return ids[order], np.stack([table[f"w{c}"].to_numpy() for c in range(k)], axis=1)[order]


def _held_limits(w: np.ndarray, p: int, tol: float | list[float]) -> np.ndarray:
    tols = [tol] * w.shape[1] if isinstance(tol, float) else tol
    total = w.sum(axis=0)
    return (1 + np.array(tols)) * np.where(total > 0, total, 1.0) / p


def _as_parts(spark, ids: np.ndarray, label: np.ndarray) -> DataFrame:
    table = pa.table({"i": pa.array(ids, pa.int64()), "part": pa.array(label.astype(np.int32))})
    return materialize(spark.createDataFrame(table), "parts")


def _held_parts(vertices: DataFrame, entries: DataFrame, p: int, weights: str, tol: float | list[float], levels: int, rounds: int, graph: packed.Packed | None) -> DataFrame:
    """The multilevel scheme with one number per vertex on the driver and packed rows on the executors."""
    ids, w = _held_weights(vertices, weights)
    limits = _held_limits(w, p, tol)
    # parts that are full of one weight and short of the other would block each other: rounds leave half the tolerance to the last step
    inner = limits if w.shape[1] == 1 else (limits + _held_limits(w, p, 0.0)) / 2
    total = w.sum(axis=0)
    small = np.minimum(limits / 4, 16 * np.where(total > 0, total, 1.0) / max(p * 40, 1))
    graphs, loads, ups = [graph or packed.pack(entries, ids)], [w], []
    while True:
        g, w = graphs[-1], loads[-1]
        edges = packed.entry_count(g)
        if (len(ups) >= levels or g.n <= max(30 * p, 600)) and g.n <= DRIVER_ROWS and edges <= DRIVER_EDGES:
            break
        label = packed.cluster(g, w, small, 1000 * len(ups))
        _, up = np.unique(label, return_inverse=True)
        n = int(up.max()) + 1 if len(up) else 0
        ups.append(up)
        loads.append(packed.load(up, w, n))
        graphs.append(packed.contract(g, up, n))
        if n > 0.95 * g.n:
            break
    g, w = graphs[-1], loads[-1]
    if g.n <= DRIVER_ROWS and packed.entry_count(g) <= DRIVER_EDGES:
        label = initial_parts(np.arange(g.n), w, *packed.arrays(g), p, inner.tolist())
    else:
        label = packed.grow(g, w, p, inner)
    for level in range(len(ups), -1, -1):
        g, w = graphs[level], loads[level]
        if level < len(ups):
            label = label[ups[level]]
        for r in range(rounds):
            label = packed.refine(g, label, w, p, inner, 5000 + 100 * level + r)
    label = packed.rebalance(graphs[0], label, loads[0], p, limits)
    packed.release(*graphs[int(graph is not None) :])
    return _as_parts(entries.sparkSession, ids, label)


def rebalance(entries: DataFrame, labels: DataFrame, p: int, limits: list[float], rounds: int = 6) -> DataFrame:
    """Move vertices that lose least out of parts beyond their limit, into parts with room."""
    spark = entries.sparkSession
    k = len(limits)
    for r in range(rounds):
        use = load(labels, k)
        use = spark.range(p).select(F.col("id").alias("label")).join(use, "label", "left").fillna(0.0)
        state = {x["label"]: [x[f"w{c}"] for c in range(k)] for x in use.collect()}  # p rows
        over = [q for q, u in state.items() if any(u[c] > limits[c] * (1 + 1e-9) for c in range(k))]
        if not over:
            break
        room = sorted((q for q in state if q not in over), key=lambda q: max(state[q][c] / limits[c] for c in range(k)))
        if not room:
            break
        excess = {q: max(1 - limits[c] / state[q][c] for c in range(k) if state[q][c] > limits[c]) for q in over}
        share = F.coalesce(F.element_at(F.create_map(*[x for q in over for x in (F.lit(q), F.lit(min(1.0, 1.3 * excess[q])))]), F.col("label")), F.lit(0.0))
        targets = F.element_at(F.array(*[F.lit(q) for q in room[: max(1, len(room) // 2)]]), (mix(F.col("i"), 31 + r) % max(1, len(room[: max(1, len(room) // 2)])) + 1).cast("int"))
        # near targets first: a neighbour's label with room, else one of the emptiest parts
        near = neighbour_labels(entries, labels).where(F.col("label").isin(room)).groupBy("i").agg(F.max(F.struct("links", "label")).alias("b"))
        # light vertices leave first: they lose little and fit anywhere
        rank = F.percent_rank().over(Window.partitionBy("label").orderBy(F.get("w", F.lit(k - 1)), mix(F.col("i"), 77 + r)))
        cand = labels.where(F.col("label").isin(over)).withColumn("rank", rank).where(F.col("rank") < share * 2)
        moves = cand.join(near, "i", "left").select("i", "label", F.coalesce("b.label", targets).alias("target"), F.coalesce("b.links", F.lit(0.0)).alias("gain"), "w")
        taken = admit_histogram(moves, use, limits, 900 + r)
        labels = materialize(apply_moves(labels, taken), "parts")
    return labels


def net_presence(pins: DataFrame, labels: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(net, label, pins of the label), and (i, label, links): of how many of i's nets the label has another pin."""
    spans = pins.join(labels.select("i", "label"), "i").groupBy("net", "label").agg(F.count(F.lit(1)).alias("n"))
    mine = pins.join(labels.select("i", F.col("label").alias("own")), "i").join(spans, "net")
    near = mine.where((F.col("label") != F.col("own")) | (F.col("n") > 1)).groupBy("i", "label").agg(F.count(F.lit(1)).cast("double").alias("links"))
    return spans, near


def column_nets(entries: DataFrame, vertices: DataFrame, repeated: bool = False) -> DataFrame:
    """net, i: column j's net holds the rows with a nonzero there, and j itself; once each unless ``repeated``."""
    pins = entries.select(F.col("j").alias("net"), "i").unionByName(vertices.select(F.col("i").alias("net"), "i"))
    return pins if repeated else pins.distinct()


def hypergraph_parts(vertices: DataFrame, entries: DataFrame, p: int, weights: str = "nnz", tol: float = 0.05, rounds: int = 4, start: DataFrame | None = None, graph: packed.Packed | None = None) -> DataFrame:
    """i, part: a graph partition refined for connectivity, which is the row layout's volume.

    Moving v to t changes the volume by (v's nets without t) less (v's nets where v is the last of its
    part): the nets of v that another vertex keeps at a label decide, so they are the score. ``graph``: the entries, packed and symmetric.
    """
    start = graph_parts(vertices, entries, p, weights, tol) if start is None else start
    if packed.held(vertices.count(), p):
        return _held_hypergraph(vertices, entries, p, weights, tol, rounds, start, graph)
    weight = vertex_weights(vertices, weights)
    k = 2 if weights == "multi" else 1
    total = weight.agg(*[F.sum(F.get("w", F.lit(c))) for c in range(k)]).first()
    limits = [(1 + tol) * (total[c] or 1.0) / p for c in range(k)]
    pins = materialize(column_nets(entries, vertices), "pins")
    labels = materialize(start.select("i", F.col("part").cast("long").alias("label")).join(weight, "i"), "hparts")
    for r in range(rounds):
        _, score = net_presence(pins, labels)
        labels = materialize(refine_round(entries, labels, limits, 7000 + r, score=score), "hparts")
    return labels.select("i", F.col("label").cast("int").alias("part"))


def _held_hypergraph(vertices: DataFrame, entries: DataFrame, p: int, weights: str, tol: float, rounds: int, start: DataFrame, graph: packed.Packed | None) -> DataFrame:
    ids, w = _held_weights(vertices, weights)
    limits = _held_limits(w, p, tol)
    first = start.select("i", "part").toArrow()
    label = np.full(len(ids), p, np.int64)
    label[np.searchsorted(ids, first["i"].to_numpy())] = first["part"].to_numpy()
    if graph is not None:
        for r in range(rounds):
            label = packed.refine_nets(graph, graph, label, w, p, limits, 7000 + r, own=True)
        return _as_parts(entries.sparkSession, ids, label)
    pins = column_nets(entries, vertices, repeated=True)
    rows = packed.pack(pins.select("i", F.col("net").alias("j")), ids, loops=True)
    nets = packed.pack(pins.select(F.col("net").alias("i"), F.col("i").alias("j")), ids, loops=True)
    for r in range(rounds):
        label = packed.refine_nets(rows, nets, label, w, p, limits, 7000 + r)
    packed.release(rows, nets)
    return _as_parts(entries.sparkSession, ids, label)


def bisect_parts(vertices: DataFrame, entries: DataFrame, p: int, weights: str = "nnz", tol: float = 0.05) -> DataFrame:
    """i, part by log2(p) levels of two-way partitions inside the parts so far (p a power of 2)."""
    if p & (p - 1):
        raise ValueError("recursive bisection needs a power of two")
    parts = vertices.select("i", F.lit(0).alias("part"))
    done = 1
    while done < p:
        both = entries.join(parts.select("i", F.col("part").alias("a")), "i").join(parts.select(F.col("i").alias("j"), F.col("part").alias("b")), "j")
        inside = materialize(both.where("a = b").select("i", "j", "v"), "inside")
        fresh = None
        for q in range(done):
            some = vertices.join(parts.where(F.col("part") == q).select("i"), "i", "left_semi")
            half = graph_parts(some, inside.join(some.select("i"), "i", "left_semi"), 2, weights, tol, levels=2, rounds=2)
            half = half.select("i", (F.lit(2 * q) + F.col("part")).cast("int").alias("part"))
            fresh = half if fresh is None else fresh.unionByName(half)
        parts, done = materialize(fresh, "bisect"), done * 2
    return parts


def nonzero_ids(entries: DataFrame) -> DataFrame:
    return entries.select("i", "j", "v", F.xxhash64("i", "j").alias("e"))


def fine_grain(entries: DataFrame, p: int, rounds: int = 4, tol: float = 0.05, start: DataFrame | None = None) -> DataFrame:
    """i, j, v, part: each nonzero a vertex, rows and columns the nets; refined for connectivity."""
    ids = materialize(nonzero_ids(entries), "nonzeros")
    pins = ids.select(F.struct(F.lit(0).alias("k"), F.col("i").alias("at")).alias("net"), F.col("e").alias("i")).unionByName(ids.select(F.struct(F.lit(1).alias("k"), F.col("j").alias("at")).alias("net"), F.col("e").alias("i")))
    pins = materialize(pins, "pins")
    seed = ids.select(F.col("e").alias("i"), bin_of(mix(F.col("i"), 5), p).cast("long").alias("label")) if start is None else ids.join(start.select("i", "j", "part"), ["i", "j"]).select(F.col("e").alias("i"), F.col("part").cast("long").alias("label"))
    labels = materialize(seed.withColumn("w", F.array(F.lit(1.0))), "fine")
    limit = [(1 + tol) * labels.count() / p]
    for r in range(rounds):
        _, score = net_presence(pins, labels)
        labels = materialize(refine_round(entries, labels, limit, 8000 + r, score=score), "fine")
    return ids.join(labels.select(F.col("i").alias("e"), F.col("label").cast("int").alias("part")), "e").select("i", "j", "v", "part")
