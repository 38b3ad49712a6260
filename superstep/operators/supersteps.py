"""The superstep loop and the algorithms that run on it.

A round: active vertices send along their out-edges, messages are folded at their targets, states are updated, and vertices
that changed are active next. Edges are placed by their source once and stay there; states are placed by id and lie in the shared checkpoint folder
between rounds. A round so has one exchange, that of folded messages; plans stay short, lost executors cost a re-read, and files of rounds gone by are removed.
"""

from __future__ import annotations

import itertools
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from superstep.operators.contract import star_components
from superstep.operators.graph import PropertyGraph
from superstep.plans.lineage import cut, forget, parts_for, placed, shuffled_rows, steady


@dataclass
class Run:
    """Final state, and for each round: senders left, stale vertices, residual, messages sent and rows shuffled. ``settled`` is false where a named number of rounds ended it first."""

    state: DataFrame
    rounds: list[dict] = field(default_factory=list)
    settled: bool = True


#: How the differences of a round are folded into one number.
NORMS = {"l1": lambda x: F.sum(x), "linf": lambda x: F.max(x), "l2": lambda x: F.sqrt(F.sum(x * x))}


def run_supersteps(
    graph: PropertyGraph, init: dict[str, Column], message: Column, fold: Callable[[Column], Column], update: dict[str, Column], active: Column,
    max_iter: int | None = None, send: str = "active", combine: str = "folded", residual: Column | None = None, until: float | None = None, every: int = 1, norm: str = "l1",
    start: Column | None = None, salt: int = 1,
) -> Run:
    """Run rounds until nobody is active, the ``residual`` (folded by ``norm``) is below ``until``, or for ``max_iter`` rounds where so many are named; then ``settled`` says whether it had come to rest.

    ``message`` reads ``s.<state>`` of the sender and ``e.<edge>``; ``update`` and ``active`` read state columns, ``got`` (the folded message, null for none) and, in ``active``
    and ``residual``, updated columns as ``new_<name>``. ``start``: who is active at first, from state columns (default: all). ``combine="grouped_list"`` gathers messages before folding them (a baseline: it needs a vertex's messages in memory).
    ``every``: rounds between two looks at the counts, for runs of a fixed length. ``salt``: edges of a vertex lie in so many partitions and its state is sent to each, so that one with a
    great part of all edges is worked on by several tasks.
    """
    spark, names = graph.edges.sparkSession, list(init)
    table = cut(graph.edges.select("src", "dst", F.struct(*graph.edges.columns).alias("e")))
    parts = parts_for(spark, table.count())
    key = F.xxhash64("src", F.pmod(F.xxhash64("dst"), F.lit(salt))) if salt > 1 else F.col("src")
    rounds, settled = [], False
    with steady(spark, parts):
        edges = placed(table.withColumn("at", key), parts, "at")
        forget(table)
        first = graph.vertices.select("id", *(c.alias(n) for n, c in init.items()))
        state = placed(first.withColumn("active", F.lit(True) if start is None else F.coalesce(start, F.lit(False))), parts, "id")
        total, held = state.count(), state
        for k in itertools.count(1) if max_iter is None else range(1, max_iter + 1):
            senders = (state.filter("active") if send == "active" else state).select(F.col("id").alias("at"), F.struct("id", *names).alias("s"))
            if salt > 1:
                senders = senders.withColumn("at", F.explode(F.array(*(F.xxhash64(F.col("s.id"), F.lit(x).cast("bigint")) for x in range(salt)))))
            counted, looked = Observation(), Observation()
            sent = edges.join(senders, "at").select(F.col("dst").alias("id"), message.alias("m")).filter("m IS NOT NULL").observe(counted, F.count(F.lit(1)).alias("messages"))
            if combine == "folded":
                folded = sent.groupBy("id").agg(fold(F.col("m")).alias("got"))
            else:
                folded = sent.groupBy("id").agg(F.collect_list("m").alias("all")).select("id", F.explode("all").alias("m")).groupBy("id").agg(fold(F.col("m")).alias("got"))
            new = state.join(folded, "id", "left").withColumns({f"new_{n}": update.get(n, F.col(n)) for n in names})
            new = new.select("id", *(F.col(f"new_{n}").alias(n) for n in names), F.coalesce(active, F.lit(False)).alias("active"), (residual if residual is not None else F.lit(0.0)).alias("__r"))
            if k % every and k != max_iter:
                state = new.drop("__r")
                continue
            new = new.observe(looked, F.coalesce(F.count_if("active"), F.lit(0)).alias("a"), F.coalesce(NORMS[norm](F.col("__r")), F.lit(0.0)).alias("r")).drop("__r")
            state = cut(new)
            forget(held)
            held = state
            seen = looked.get
            rounds.append({"round": k, "active": seen["a"], "stale": total - seen["a"], "residual": seen["r"], "messages": counted.get["messages"], "shuffled": shuffled_rows(new)})
            if seen["a"] == 0 or (until is not None and seen["r"] < until):
                settled = True
                break
        forget(edges)
    return Run(state, rounds, settled)


def page_rank(
    graph: PropertyGraph, damping: float = 0.85, tol: float | None = None, fixed_iter: int | None = None, max_iter: int = 200, dangling: str = "drop", weight: str | None = None,
    sources: list | None = None, mode: str = "full", send: str = "all", combine: str = "folded", norm: str = "l1",
) -> Run:
    """Rank by rounds of (1 - damping) + damping * incoming shares from rank 1 each (not normalised); ``state`` has ``id, rank``.

    ``fixed_iter``: so many rounds; else until the change (``norm``: l1, l2 or linf) is below ``tol`` (default 1e-6), or ``max_iter`` rounds, which ``settled`` tells apart. ``weight``: shares by an edge column. ``sources``: only these get the base share and start with 1.
    ``dangling``: vertices without out-edges drop their rank, give it to all (``uniform``) or to themselves (``self``). ``mode="delta"``: only changes travel.
    """
    if fixed_iter is None and tol is None and mode != "delta":
        tol = 1e-6
    w = F.col(weight) if weight else F.lit(1.0)
    out = graph.edges.groupBy("src").agg(F.sum(w).alias("__out"))
    edges = graph.edges.withColumn("__w", w).join(out, "src").select("src", "dst", (F.col("__w") / F.col("__out")).alias("share"))
    if dangling != "drop":
        ends = graph.vertices.join(out, graph.vertices["id"] == out["src"], "left_anti").select("id")
        if dangling == "self":
            edges = edges.unionByName(ends.select(F.col("id").alias("src"), F.col("id").alias("dst"), F.lit(1.0).alias("share")))
    start = F.lit(1.0) if sources is None else F.col("id").isin(sources).cast("double")
    g = PropertyGraph(graph.vertices.select("id"), edges)
    n = max_iter if fixed_iter is None else fixed_iter
    if mode == "delta":
        # round 1 in full, then pending changes alone
        init = {"rank": start, "pending": start, "base": (1 - damping) * start, "first": F.lit(True)}
        got = F.coalesce("got", F.lit(0.0)) * damping
        change = F.when(F.col("first"), F.col("base") + got - F.col("rank")).otherwise(got)
        update = {"rank": F.col("rank") + change, "pending": change, "first": F.lit(False)}
        return run_supersteps(g, init, F.col("s.pending") * F.col("e.share"), F.sum, update, F.abs("new_pending") > (tol or 0.0), n, "active", combine, F.abs("new_pending"), norm=norm)
    if dangling == "uniform":
        return _rank_uniform(g, ends, damping, n, tol, norm)
    init = {"rank": start, "base": (1 - damping) * start}
    update = {"rank": F.col("base") + damping * F.coalesce("got", F.lit(0.0))}
    return run_supersteps(g, init, F.col("s.rank") * F.col("e.share"), F.sum, update, F.lit(True), n, send, combine, F.abs(F.col("new_rank") - F.col("rank")), tol, 1 if tol else 2, norm)


def _rank_uniform(g: PropertyGraph, ends: DataFrame, damping: float, rounds: int, tol: float | None, norm: str) -> Run:
    """Dangling rank is summed each round (one number) and shared by all."""
    edges = cut(g.edges)
    state = cut(g.vertices.join(ends.withColumn("lost", F.lit(True)), "id", "left").select("id", F.lit(1.0).alias("rank"), F.coalesce("lost", F.lit(False)).alias("lost"), F.lit(0.0).alias("was")))
    n, log, settled = state.count(), [], False
    for k in range(1, rounds + 1):
        lost = state.agg(F.coalesce(F.sum(F.when(F.col("lost"), F.col("rank"))), F.lit(0.0)).alias("x")).first()["x"]
        got = edges.join(state, edges["src"] == state["id"]).groupBy(edges["dst"].alias("to")).agg(F.sum(F.col("rank") * F.col("share")).alias("got"))
        new = cut(state.join(got, state["id"] == got["to"], "left").select("id", ((1 - damping) + damping * (F.coalesce("got", F.lit(0.0)) + lost / n)).alias("rank"), "lost", F.col("rank").alias("was")))
        r = new.agg(NORMS[norm](F.abs(F.col("rank") - F.col("was"))).alias("r")).first()["r"]
        log.append({"round": k, "residual": r})
        forget(state)
        state = new
        if tol is not None and r < tol:
            settled = True
            break
    forget(edges)
    return Run(state.drop("was"), log, settled)


def connected_components(graph: PropertyGraph, pick: str = "max", method: str = "contract", mode: str = "fold", max_iter: int | None = None, send: str = "active", combine: str = "folded", salt: int = 1) -> Run:
    """Weak components; ``state`` has ``id, component``, the largest (or smallest) id of each.

    ``contract``: logarithmic rounds, however long the paths. ``spread``: labels travel an edge a round, until all are settled or for ``max_iter`` rounds where so many are named. ``mode="overwrite"`` spreads with the own label left out of the fold and
    may never settle (a baseline: give ``max_iter``).
    """
    if mode == "fold" and method == "contract":
        low = star_components(graph.edges)
        every = graph.vertices.select("id").join(low, "id", "left").select("id", F.coalesce("component", "id").alias("low"))
        if pick == "min":
            return Run(every.withColumnRenamed("low", "component"))
        top = every.groupBy("low").agg(F.max("id").alias("component"))
        return Run(every.join(top, "low").select("id", "component"))
    if mode == "overwrite" and max_iter is None:
        raise ValueError("overwrite may never settle: max_iter is needed")
    best, fold = (F.greatest, F.max) if pick == "max" else (F.least, F.min)
    new = best("component", "got") if mode == "fold" else F.coalesce("got", "component")
    g = PropertyGraph(graph.vertices.select("id"), graph.edges.select("src", "dst")).symmetrize()
    return run_supersteps(g, {"component": F.col("id")}, F.col("s.component"), fold, {"component": new}, F.col("new_component") != F.col("component"), max_iter, "all" if mode == "overwrite" else send, combine, salt=salt)


def max_ancestor(graph: PropertyGraph, max_iter: int | None = None, by: Column | None = None) -> Run:
    """The largest id (or value of ``by``) that reaches each vertex, its own included; ``state`` has ``id, label``."""
    g = PropertyGraph(graph.vertices, graph.edges.select("src", "dst").distinct())
    return run_supersteps(g, {"label": F.col("id") if by is None else by}, F.col("s.label"), F.max, {"label": F.greatest("label", "got")}, F.col("new_label") != F.col("label"), max_iter)


def hop_distance(graph: PropertyGraph, landmarks: list, max_iter: int | None = None) -> Run:
    """Fewest edges from any landmark; null where none reaches (or none within ``max_iter``, if so many rounds are named and ``settled`` is false). ``state`` has ``id, hops``."""
    start = F.when(F.col("id").isin(landmarks), 0).cast("bigint")
    new = F.least("hops", "got")
    g = PropertyGraph(graph.vertices.select("id"), graph.edges.select("src", "dst"))
    return run_supersteps(g, {"hops": start}, F.col("s.hops") + 1, F.min, {"hops": new}, ~F.col("new_hops").eqNullSafe(F.col("hops")), max_iter, start=F.col("hops").isNotNull())


def trimmed(graph: PropertyGraph) -> DataFrame:
    """``id, alone`` for each vertex: alone if it goes when vertices without an edge in, or without one out, are taken away again and again. Such vertices are on no cycle.

    Only vertices that have just gone send, to both sides, so a long path costs one message a round.
    """
    e = graph.edges.select("src", "dst").filter("src <> dst").distinct()
    both = e.select("src", "dst", F.lit(1).alias("i"), F.lit(0).alias("o")).unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"), F.lit(0).alias("i"), F.lit(1).alias("o")))
    ends = both.groupBy(F.col("dst").alias("id")).agg(F.sum("i").alias("i"), F.sum("o").alias("o"))
    v = graph.vertices.select("id").join(ends, "id", "left").select("id", F.coalesce("i", F.lit(0)).alias("i"), F.coalesce("o", F.lit(0)).alias("o"))
    gone = lambda i, o: (i <= 0) | (o <= 0)
    init = {"i": F.col("i"), "o": F.col("o"), "alone": gone(F.col("i"), F.col("o"))}
    less = lambda c: F.col(c) - F.coalesce(F.col(f"got.{c}"), F.lit(0))
    update = {"i": less("i"), "o": less("o"), "alone": F.col("alone") | gone(less("i"), less("o"))}
    fold = lambda m: F.struct(F.sum(m["i"]).alias("i"), F.sum(m["o"]).alias("o"))
    run = run_supersteps(PropertyGraph(v, both), init, F.struct("e.i", "e.o"), fold, update, F.col("new_alone") & ~F.col("alone"), start=F.col("alone"))
    return run.state.select("id", "alone")


def strongly_connected_components(graph: PropertyGraph, trim: bool = True) -> DataFrame:
    """``id, component``, the largest id of each class.

    Turns until nothing is left: vertices on no cycle are trimmed off (each a class of its own); the others are coloured by the greatest random number that reaches them; those of a colour that
    reach its root are a class; edges between colours lie in no class and go for good. By random numbers a chain of classes falls into parts at each turn, so
    turns are few however the ids lie. Each turn settles at least one class of each colour, so no number of turns has to be named.
    """
    rest, edges, settled = cut(graph.vertices.select("id").distinct()), cut(graph.edges.select("src", "dst").filter("src <> dst").distinct()), []
    for turn in itertools.count():
        if trim:
            gone = trimmed(PropertyGraph(rest, edges))
            settled.append(cut(gone.filter("alone").select("id", F.col("id").alias("root"))))
            rest, old = cut(gone.filter("NOT alone").select("id")), rest
            forget(old)
            inside = lambda c: rest.withColumnRenamed("id", c)  # noqa: B023, E731
            edges, old = cut(edges.join(inside("src"), "src", "left_semi").join(inside("dst"), "dst", "left_semi").select("src", "dst")), edges
            forget(old)
        if not rest.take(1):
            break
        # a number and the id, so that no two vertices share a label
        colour = max_ancestor(PropertyGraph(rest, edges), by=F.struct(F.xxhash64("id", F.lit(turn)).alias("n"), F.col("id").alias("root"))).state.select("id", "label")
        c = lambda end, name: colour.select(F.col("id").alias(end), F.col("label").alias(name))  # noqa: B023, E731
        edges, old = cut(edges.join(c("src", "a"), "src").join(c("dst", "b"), "dst").filter("a = b").select("src", "dst")), edges
        forget(old)
        is_root = F.col("label.root") == F.col("id")
        back = run_supersteps(
            PropertyGraph(colour, edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))), {"label": F.col("label"), "hit": is_root}, F.when(F.col("s.hit"), F.lit(True)), F.max,
            {"hit": F.col("hit") | F.coalesce("got", F.lit(False))}, F.col("new_hit") != F.col("hit"), start=F.col("hit"),
        )
        settled.append(cut(back.state.filter("hit").select("id", F.col("label.root").alias("root"))))
        rest, old = cut(back.state.filter("NOT hit").select("id")), rest
        forget(old)
        left = lambda c: rest.withColumnRenamed("id", c)  # noqa: B023, E731
        edges, old = cut(edges.join(left("src"), "src", "left_semi").join(left("dst"), "dst", "left_semi").select("src", "dst")), edges
        forget(old)
        if not rest.take(1):
            break
    every = settled[0]
    for more in settled[1:]:
        every = every.unionByName(more)
    if len(settled) > 2:
        every = cut(every)
        for old in settled:
            forget(old)
    top = every.groupBy("root").agg(F.max("id").alias("component"))
    return every.join(top, "root").select("id", "component")


def triangle_count(graph: PropertyGraph, per_vertex: bool = True, oriented: bool = True) -> DataFrame:
    """``id, triangles`` for every vertex, or one row ``triangles``. Edges go from lower to higher (degree, id), which bounds a hub's pairs; ``oriented=False`` is the baseline by id alone."""
    e = cut(graph.canonical().edges)
    if oriented:
        deg = e.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count("*").alias("d"))
        end = lambda c: deg.select(F.col("id").alias(c), F.struct("d", "id").alias(f"{c}_k"))
        ranked = e.join(end("src"), "src").join(end("dst"), "dst")
        first = F.col("src_k") < F.col("dst_k")
        e = cut(ranked.select(F.when(first, F.col("src")).otherwise(F.col("dst")).alias("src"), F.when(first, F.col("dst")).otherwise(F.col("src")).alias("dst")))
    wedges = e.alias("a").join(e.alias("b"), F.col("a.src") == F.col("b.src")).filter("a.dst < b.dst").select(F.col("a.src").alias("x"), F.col("a.dst").alias("y"), F.col("b.dst").alias("z"))
    closing = e.select(F.least("src", "dst").alias("y"), F.greatest("src", "dst").alias("z"))
    found = wedges.join(closing, ["y", "z"])
    if not per_vertex:
        return found.agg(F.count("*").alias("triangles"))
    n = found.select(F.explode(F.array("x", "y", "z")).alias("id")).groupBy("id").agg(F.count("*").alias("triangles"))
    return graph.vertices.select("id").join(n, "id", "left").select("id", F.coalesce("triangles", F.lit(0)).cast("bigint").alias("triangles"))


def label_propagation(graph: PropertyGraph, rounds: int) -> DataFrame:
    """``id, label`` after ``rounds`` of taking the most frequent label among neighbours (ties: the smallest)."""
    e = cut(graph.symmetrize().edges.select("src", "dst").distinct())
    state = cut(graph.vertices.select("id", F.col("id").alias("label")))
    for _ in range(rounds):
        votes = e.join(state, e["src"] == state["id"]).groupBy(e["dst"].alias("to"), "label").agg(F.count("*").alias("n"))
        won = votes.groupBy("to").agg(F.max_by("label", F.struct("n", -F.col("label"))).alias("new"))
        new = cut(state.join(won, state["id"] == won["to"], "left").select("id", F.coalesce("new", "label").alias("label")))
        forget(state)
        state = new
    forget(e)
    return state


def k_core(graph: PropertyGraph, k: int) -> DataFrame:
    """Ids of the largest part in which every vertex has ``k`` neighbours. Only vertices that have just been peeled off send, so a round costs what it peels."""
    g = PropertyGraph(graph.vertices, graph.canonical().edges.select("src", "dst")).symmetrize()
    degree = g.edges.groupBy(F.col("src").alias("id")).agg(F.count("*").alias("d"))
    peeled = F.col("d") - F.coalesce("got", F.lit(0)) < k
    run = run_supersteps(
        PropertyGraph(degree, g.edges), {"d": F.col("d"), "off": F.col("d") < k}, F.lit(1), F.count, {"d": F.col("d") - F.coalesce("got", F.lit(0)), "off": F.col("off") | peeled},
        F.col("new_off") & ~F.col("off"), start=F.col("off"),
    )
    return run.state.filter("NOT off").select("id")
