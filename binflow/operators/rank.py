"""Vertex ranking under different ways of moving contributions. All give the same scores.

``arith="float"`` computes in doubles. ``arith="fixed"`` keeps scores as integers scaled by 2**40 with damping 17/20, so sums do
not depend on their order and all strategies agree to the last bit. A vertex without out-edges sends nothing; with
``dangling="uniform"`` its score is spread over all vertices.

A layout (edges clustered for a strategy, with their sources' out-degrees) is built once and checkpointed. The state
between rounds holds a row for each vertex that something came in for; all others have one and the same score, a number. So a
round reads the state once and needs no join with the vertices, and the plan grows by the same few exchanges
with each round: m messages once, and n scores. Every ``truncate`` rounds the scores are written and read again.

Layouts by block and fixed slots are joined on two keys of which they are clustered by one. ``session.tuned`` (part
of ``build_session``) lets the engine use that; without it the results are the same but the layout is moved again each round.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from ..functions.bins import bin_count, bin_of, bin_width, offset_in, shift_of
from ..session import cut, discard, layout_partitions, pinned
from ..sources.graphs import Graph

SCALE = 1 << 40
BROADCAST_BYTES = 64 << 20
BROADCAST_ROWS = 100_000
VALUE = {"float": "double", "fixed": "long"}


@dataclass
class State:
    """(vid, score) of the vertices that something came in for; every other vertex has the score ``rest``."""

    scores: DataFrame | None
    rest: float | int


Sums = Callable[[State], DataFrame]


def first_share(n: int, arith: str = "float") -> float | int:
    return SCALE // n if arith == "fixed" else 1.0 / n


def base_share(n: int, arith: str = "float", damping: float = 0.85) -> float | int:
    """What a vertex gets in any case."""
    return 3 * SCALE // (20 * n) if arith == "fixed" else (1 - damping) / n


def start(g: Graph, arith: str = "float") -> DataFrame:
    """(vid, outdeg, score): every vertex with an equal share."""
    out = g.vertices().join(g.out_degrees().withColumnRenamed("src", "vid"), "vid", "left")
    return out.select("vid", F.coalesce("outdeg", F.lit(0)).alias("outdeg"), F.lit(first_share(g.n, arith)).alias("score"))


def contribution(arith: str = "float", score: str = "score") -> Column:
    """What a vertex sends along each out-edge; nothing from a vertex without any."""
    share = F.expr(f"{score} div outdeg") if arith == "fixed" else F.col(score) / F.col("outdeg")
    return F.when(F.col("outdeg") > 0, share)


def sent(scores: DataFrame, arith: str) -> DataFrame:
    """(src, contrib) of the vertices that send, from (vid, outdeg, score)."""
    return scores.where("outdeg > 0").select(F.col("vid").alias("src"), contribution(arith).alias("contrib"))


def with_degrees(g: Graph) -> DataFrame:
    """The edges with their sources' out-degrees, written once."""
    return cut(g.edges.join(g.out_degrees(), "src"))


def along(rows: DataFrame, state: State, arith: str, small: bool = False) -> DataFrame:
    """``rows`` (src, outdeg and more) with what the source sends (``contrib``). Rows stay where they are; the
    scores come to them."""
    if state.scores is None:
        rows = rows.withColumn("score", F.lit(state.rest))
    else:
        s = state.scores.select(F.col("vid").alias("src"), "score")
        rows = rows.join(F.broadcast(s) if small else s.hint("shuffle_hash"), "src", "left").withColumn("score", F.coalesce("score", F.lit(state.rest)))
    return rows.withColumn("contrib", contribution(arith)).drop("score", "outdeg")


def lost_score(sinks: DataFrame, n_sinks: int, state: State) -> float | int:
    """The summed score of the vertices without out-edges; the state must have been written."""
    if state.scores is None:
        return state.rest * n_sinks
    r = sinks.join(state.scores, "vid").agg(F.count("*").alias("k"), F.sum("score").alias("s")).first()
    return (r["s"] or 0) + state.rest * (n_sinks - r["k"])


def iterate(g: Graph, sums_of: Sums, iterations: int, arith: str = "float", damping: float = 0.85, truncate: int = 4, dangling: str = "drop") -> DataFrame:
    """(vid, score) after a number of rounds of ``sums_of`` (state -> (dst, total))."""
    base, state, written = base_share(g.n, arith, damping), State(None, first_share(g.n, arith)), []
    spread = dangling == "uniform"
    sinks = cut(g.vertices().join(g.edges.select(F.col("src").alias("vid")), "vid", "left_anti")) if spread else None
    n_sinks = sinks.count() if spread else 0
    for i in range(1, iterations + 1):
        rest = base
        if spread:
            lost = lost_score(sinks, n_sinks, state)
            rest += 17 * lost // (20 * g.n) if arith == "fixed" else damping * lost / g.n
        gained = F.expr("17 * total div 20") if arith == "fixed" else damping * F.col("total")
        scores = sums_of(state).select(F.col("dst").alias("vid"), (F.lit(rest) + gained).alias("score"))
        if i < iterations and (spread or i % truncate == 0):
            scores = cut(scores)
            discard(*written)
            written = [scores]
        state = State(scores, rest)
    return everyone(g, state)


def full_state(g: Graph) -> State:
    """Equal shares as a written table, for rounds that are run or timed by themselves."""
    return State(cut(everyone(g, State(None, first_share(g.n)))), base_share(g.n))


def everyone(g: Graph, state: State) -> DataFrame:
    """(vid, score) of all vertices."""
    if state.scores is None:
        return g.vertices().withColumn("score", F.lit(state.rest))
    return g.vertices().join(state.scores, "vid", "left").select("vid", F.coalesce("score", F.lit(state.rest)).alias("score"))


# --- whole graph


def delivered(rows: DataFrame, *key: str, ready: bool = True) -> tuple[DataFrame, DataFrame]:
    """(rows pinned by ``key``, routes pinned by source): a source's score is sent once to each place that has edges of it, and
    meets the edges there."""
    routes = pinned(rows.select(*key, "src", "outdeg").distinct(), "src")
    return pinned(rows.drop("outdeg"), *key, ready=ready), routes


def met(rows: DataFrame, routes: DataFrame, state: State, arith: str, *key: str) -> DataFrame:
    """The rows with their sources' contributions."""
    parts = layout_partitions(rows.sparkSession)
    sendings = along(routes, state, arith).repartition(parts, *key)
    return rows.join(sendings.hint("shuffle_hash"), [*key, "src"])


def pull_sums(g: Graph, arith: str = "float", broadcast_bytes: int = BROADCAST_BYTES) -> Sums:
    """Every destination gathers its in-neighbours' contributions. The scores are broadcast while they fit a checked size (edges are
    clustered by destination, sums need no exchange); beyond it they are delivered to the places that need them."""
    e = with_degrees(g)
    if g.n * 16 <= broadcast_bytes:
        edges = pinned(e, "dst")
        discard(e)
        return lambda state: along(edges, state, arith, small=True).groupBy("dst").agg(F.sum("contrib").alias("total"))
    homes = F.pmod(F.xxhash64("dst"), F.lit(16 * layout_partitions(g.spark)))
    edges, routes = delivered(e.withColumn("home", homes), "home")
    discard(e)
    return lambda state: met(edges, routes, state, arith, "home").groupBy("home", "dst").agg(F.sum("contrib").alias("total")).select("dst", "total")


def push_sums(g: Graph, arith: str = "float", combine: bool = True) -> Sums:
    """Every source scatters to its destinations' sums. With ``combine`` (the engine's own habit) partial sums are formed where
    the messages arise; without, every message moves."""
    e = with_degrees(g)
    edges = pinned(e, "src")
    discard(e)

    def sums(state):
        messages = along(edges, state, arith).select("dst", "contrib")
        return (messages if combine else messages.repartition(F.col("dst"))).groupBy("dst").agg(F.sum("contrib").alias("total"))

    return sums


def pull(g: Graph, iterations: int = 10, damping: float = 0.85, arith: str = "float", broadcast_bytes: int = BROADCAST_BYTES, **more) -> DataFrame:
    return iterate(g, pull_sums(g, arith, broadcast_bytes), iterations, arith, damping, **more)


def push(g: Graph, iterations: int = 10, damping: float = 0.85, arith: str = "float", combine: bool = True, **more) -> DataFrame:
    return iterate(g, push_sums(g, arith, combine), iterations, arith, damping, **more)


def one_step(g: Graph, arith: str = "float", damping: float = 0.85) -> DataFrame:
    """The recurrence applied once to equal shares."""
    return pull(g, 1, damping, arith)


# --- cache blocking


def block_storage(k: float, r: int) -> str:
    """An edge list costs less than an index per block if vertices have fewer than two edges for each block."""
    return "edgelist" if k < 2 * r else "csr"


def block_storage_of(k: str, r: str) -> Column:
    """``block_storage`` of two columns."""
    return F.when(F.col(k) < 2 * F.col(r), "edgelist").otherwise("csr")


def blocks(edges: DataFrame, width: int, direction: str = "push", storage: str = "edgelist", grid: tuple[int, int] | None = None) -> DataFrame:
    """Edges by block: ranges of destinations (push), of sources (pull) or of both (grid of widths). Other columns of a source
    come along."""
    if grid:
        key = F.concat_ws("-", bin_of("src", grid[0]), bin_of("dst", grid[1]))
    else:
        key = bin_of("dst" if direction == "push" else "src", width)
    e = edges.withColumn("block_id", key)
    if storage == "csr":
        more = [c for c in edges.columns if c not in ("src", "dst")]
        return e.groupBy("block_id", "src", *more).agg(F.array_sort(F.collect_list("dst")).alias("nbrs"))
    return e


def blocked_sums(g: Graph, width: int, direction: str = "push", storage: str = "edgelist", grid: tuple[int, int] | None = None, arith: str = "float") -> Sums:
    """Cache blocking: the graph is cut into blocks, and every block reads the contributions of its sources anew (they are
    delivered to it; its edges do not move). Destination blocks own their sums; source and grid blocks leave partial
    sums that are added up. ``storage="auto"`` goes by ``block_storage``."""
    e = with_degrees(g)
    if storage == "auto":
        storage = block_storage(e.count() / g.n, bin_count(g.n, width))
    layout, routes = delivered(blocks(e, width, direction, storage, grid), "block_id", ready=storage != "csr")
    discard(e)

    def sums(state):
        part = met(layout, routes, state, arith, "block_id")
        if storage == "csr":
            part = part.select("block_id", "contrib", F.explode("nbrs").alias("dst"))
        part = part.groupBy("block_id", "dst").agg(F.sum("contrib").alias("total"))
        if direction == "push" and not grid:
            return part.select("dst", "total")
        return part.groupBy("dst").agg(F.sum("total").alias("total"))

    return sums


def blocked(g: Graph, width: int, iterations: int = 10, direction: str = "push", storage: str = "edgelist", grid: tuple[int, int] | None = None, damping: float = 0.85, arith: str = "float", **more) -> DataFrame:
    return iterate(g, blocked_sums(g, width, direction, storage, grid, arith), iterations, arith, damping, **more)


def blocked_in_turn(g: Graph, width: int, scores: DataFrame, arith: str = "float") -> DataFrame:
    """One iteration's sums, one block after the other: blocks are dealt out to the tasks, and a task takes its blocks in turn, with
    one dense slice of sums at a time. However many blocks there are, edges and scores are read once."""
    from ..functions.udfs import drain_in_turn

    messages = blocks(g.edges, width).join(sent(scores, arith), "src").where("dst is not null").select("block_id", "dst", "contrib")
    return drain_in_turn(messages.repartition(F.col("block_id")).sortWithinPartitions("block_id"), width, VALUE[arith])


# --- binning


def fill(edges: DataFrame, scores: DataFrame, width: int, arith: str = "float", partitions: int | None = None) -> DataFrame:
    """Binning: (bin_id, dst, contrib), every message in its destination's bin, from (vid, outdeg, score). The exchange is the
    bins: below it there is no partial sum, each writing task keeps its own part of every bin."""
    m = edges.join(sent(scores, arith), "src").select(bin_of("dst", width).alias("bin_id"), "dst", "contrib")
    return m.repartition(partitions, "bin_id") if partitions else m.repartition(F.col("bin_id"))


def drain(bins: DataFrame, *part: str) -> DataFrame:
    """Accumulate: each bin's owner sums its slice, without a further exchange. With ``part`` a bin lies in parts, whose sums are
    added up."""
    sums = bins.groupBy("bin_id", *part, "dst").agg(F.sum("contrib").alias("total"))
    return sums.groupBy("bin_id", "dst").agg(F.sum("total").alias("total")) if part else sums


def bin_parts(edges: DataFrame, width: int, most: int) -> tuple[DataFrame, bool]:
    """Edges (src, dst, ...) with their bin and its part, and whether any bin has parts: a bin of more than ``most`` messages
    is split by hash of the edge, so a message's part is the same in every round and in every attempt of a task."""
    e = edges.withColumn("bin_id", bin_of("dst", width))
    large = e.groupBy("bin_id").agg(F.count("*").alias("_n")).where(F.col("_n") > most).select("bin_id", F.ceil(F.col("_n") / most).alias("_parts"))
    large = cut(large)
    rows = large.count()
    if not rows:
        return e.withColumn("part", F.lit(0)), False
    e = e.join(F.broadcast(large) if rows <= BROADCAST_ROWS else large, "bin_id", "left")
    return e.withColumn("part", F.coalesce(F.pmod(F.xxhash64("src", "dst"), F.col("_parts")), F.lit(0)).cast("int")).drop("_parts"), True


def binned_sums(g: Graph, width: int, arith: str = "float", partitions: int | None = None, hub: int = 1 << 26, packed: bool = False) -> Sums:
    """Propagation blocking: messages are binned by destination range, then each bin is drained. Bins of more than ``hub``
    messages are split below the exchange. With ``packed`` messages are gathered into rows of many before they move."""
    from ..functions.udfs import fill_packed

    weighted = with_degrees(g)
    e, split = bin_parts(weighted, width, hub)
    edges, part = pinned(e, "src", ready=not split), ["part"] if split else []
    discard(weighted)

    def sums(state):
        messages = along(edges, state, arith).select("bin_id", *part, "dst", "contrib")
        if packed:
            rows = fill_packed(messages, width, value=VALUE[arith])
            rows = (rows.repartition(partitions, "bin_id") if partitions else rows.repartition(F.col("bin_id"))).select("bin_id", F.explode(F.arrays_zip("dsts", "contribs")).alias("m"))
            return drain(rows.select("bin_id", F.col("m.dsts").alias("dst"), F.col("m.contribs").alias("contrib"))).select("dst", "total")
        keys = [F.col(c) for c in ("bin_id", *part)]
        bins = messages.repartition(partitions, *keys) if partitions else messages.repartition(*keys)
        return drain(bins, *part).select("dst", "total")

    return sums


def binned(g: Graph, width: int, iterations: int = 10, damping: float = 0.85, arith: str = "float", partitions: int | None = None, hub: int = 1 << 26, packed: bool = False, **more) -> DataFrame:
    return iterate(g, binned_sums(g, width, arith, partitions, hub, packed), iterations, arith, damping, **more)


# --- binning in fixed slots


def chunk_width(width: int) -> int:
    """Chunks of sources are no wider than bins, and a chunk's vector of values is at most half a megabyte."""
    return min(width, 1 << 16)


def slot_plan(g: Graph, width: int) -> DataFrame:
    """(chunk_id, bin_id, src_off, dst_off): every message's fixed slot."""
    return _slots(g.edges, width)


def _slots(edges: DataFrame, width: int) -> DataFrame:
    chunk = chunk_width(width)
    m = F.struct(offset_in("src", chunk).cast("int").alias("s"), offset_in("dst", width).cast("int").alias("d"))
    e = edges.groupBy(bin_of("src", chunk).alias("chunk_id"), bin_of("dst", width).alias("bin_id")).agg(F.array_sort(F.collect_list(m)).alias("m"))
    return e.select("chunk_id", "bin_id", F.col("m.s").alias("src_off"), F.col("m.d").alias("dst_off"))


def captured_plan(g: Graph, width: int, arith: str = "float", state: State | None = None) -> tuple[DataFrame, DataFrame]:
    """(plan, sums): a first round of row-wise binning is run and its bins are written; a message's slot is its place among its
    chunk's messages in the bin as it was written, and the same bins are drained for the round's sums."""
    state = state or State(None, first_share(g.n, arith))
    messages = along(with_degrees(g), state, arith).withColumn("bin_id", bin_of("dst", width))
    bins = cut(messages.repartition(F.col("bin_id")))
    return _slots(bins.select("src", "dst"), width), drain(bins).select("dst", "total")


def pack(scores: DataFrame, width: int, arith: str = "float", wire: str | None = None) -> DataFrame:
    """(chunk_id, vals): contributions of a chunk's vertices as one array, by offset, from (vid, outdeg, score) of all vertices."""
    v = F.coalesce(contribution(arith), F.lit(0).cast(VALUE[arith]))
    key = F.col("chunk_id") if "chunk_id" in scores.columns else bin_of("vid", chunk_width(width)).alias("chunk_id")
    p = scores.groupBy(key).agg(F.array_sort(F.collect_list(F.struct("vid", (v.cast(wire) if wire else v).alias("c")))).alias("p"))
    return p.select("chunk_id", F.col("p.c").alias("vals"))


def emit(routes: DataFrame, vectors: DataFrame) -> DataFrame:
    """(bin_id, chunk_id, contribs): only values, in slot order."""
    vals = F.col("vals")
    return routes.join(vectors.hint("shuffle_hash"), "chunk_id").select("bin_id", "chunk_id", F.transform("src_off", lambda i: F.element_at(vals, i + 1)).alias("contribs"))


def land(payload: DataFrame, landing: DataFrame, width: int) -> DataFrame:
    """(dst, total): values and stored destinations are read side by side."""
    both = landing.join(payload.hint("shuffle_hash"), ["bin_id", "chunk_id"]).select("bin_id", F.explode(F.arrays_zip("dst_off", "contribs")).alias("m"))
    sums = both.groupBy("bin_id", F.col("m.dst_off").alias("off")).agg(F.sum(F.col("m.contribs")).alias("total"))
    return sums.select((F.shiftleft(F.col("bin_id").cast("long"), shift_of(width)) + F.col("off")).alias("dst"), "total")


def fixed_sums(g: Graph, width: int, arith: str = "float", wire: str | None = None, capture: bool = False) -> Sums:
    """Deterministic propagation blocking: slots are fixed, destinations are stored once with the bins, and each
    iteration moves packed arrays of contributions only (``wire="float"`` halves them, at single precision). With ``capture`` the
    slots are taken from the first round, which is binned row by row."""
    chunk, parts, kept = chunk_width(width), layout_partitions(g.spark), {}
    degrees = g.vertices().join(g.out_degrees().withColumnRenamed("src", "vid"), "vid", "left").withColumn("chunk_id", bin_of("vid", chunk))
    degrees = pinned(degrees.withColumn("outdeg", F.coalesce("outdeg", F.lit(0))), "chunk_id")

    def prepare(plan: DataFrame) -> None:
        plan = cut(plan)
        kept["routes"] = pinned(plan.select("chunk_id", "bin_id", "src_off"), "chunk_id", ready=True)
        kept["landing"] = pinned(plan.select("bin_id", "chunk_id", "dst_off"), "bin_id", ready=True)
        discard(plan)

    if not capture:
        prepare(slot_plan(g, width))

    def vectors(state: State) -> DataFrame:
        rows = degrees.withColumn("score", F.lit(state.rest))
        if state.scores is not None:
            own = state.scores.withColumn("chunk_id", bin_of("vid", chunk)).repartition(parts, "chunk_id")
            rows = degrees.join(own.hint("shuffle_hash"), ["chunk_id", "vid"], "left").withColumn("score", F.coalesce("score", F.lit(state.rest)))
        return pack(rows, width, arith, wire)

    def sums(state: State) -> DataFrame:
        if not kept:
            plan, first = captured_plan(g, width, arith, state)
            prepare(plan)
            return first
        payload = emit(kept["routes"], vectors(state)).repartition(parts, "bin_id")
        return land(payload, kept["landing"], width)

    return sums


def binned_fixed(g: Graph, width: int, iterations: int = 10, damping: float = 0.85, arith: str = "float", wire: str | None = None, capture: bool = False, **more) -> DataFrame:
    return iterate(g, fixed_sums(g, width, arith, wire, capture), iterations, arith, damping, **more)


# --- any strategy


def until(g: Graph, tol: float = 1e-6, most: int = 100, damping: float = 0.85, strategy: str = "push", width: int = 1 << 15) -> tuple[DataFrame, int, float]:
    """(scores, rounds, last change): rounds until the scores' summed absolute change is at most ``tol``. The change is
    observed while the scores are written, so a round is one job."""
    sums, base = SUMS[strategy](g, width), base_share(g.n, "float", damping)
    scores = cut(everyone(g, State(None, first_share(g.n))))
    for i in range(1, most + 1):
        new = sums(State(scores, base)).select(F.col("dst").alias("vid"), (F.lit(base) + damping * F.col("total")).alias("_new"))
        new = scores.withColumnRenamed("score", "_old").join(new, "vid", "left").withColumn("score", F.coalesce("_new", F.lit(base)))
        seen = Observation()
        new = cut(new.observe(seen, F.sum(F.abs(F.col("score") - F.col("_old"))).alias("change")).select("vid", "score"))
        discard(scores)
        scores, change = new, seen.get["change"] or 0.0
        if change <= tol:
            break
    return scores, i, change


def choose(g: Graph, cache_words: int, b: int = 16, sharers: int = 1) -> tuple[str, int]:
    """(strategy, width) of least modelled traffic: from the number of vertices, the edges a vertex and a hint of locality that
    costs one scan (the share of edges whose ends lie within a cache of each other)."""
    from ..plans import model

    near, m = g.edges.agg(F.sum((F.abs(F.col("src") - F.col("dst")) < cache_words).cast("long")), F.count("*")).first()
    width = max(1, bin_width(cache_words, sharers) // 2)
    miss = (1 - (near or 0) / max(m, 1)) * max(0.0, 1 - cache_words / g.n)
    point = model.grid(g.spark, [("g", float(g.n), max(m, 1) / g.n, float(b), float(cache_words), float(bin_count(g.n, width)))])
    return model.advise_with_locality(point.withColumn("miss", F.lit(miss)), "miss").first()["advice"], width


def auto(g: Graph, cache_words: int, iterations: int = 10, **options) -> DataFrame:
    """(vid, score) under the strategy that ``choose`` names. Blocks take the storage that costs less."""
    strategy, width = choose(g, cache_words)
    if strategy.startswith("cb"):
        return blocked(g, width, iterations, storage="auto", **options)
    return STRATEGIES[strategy](g, width, iterations=iterations, **options)


STRATEGIES: dict[str, Callable[..., DataFrame]] = {
    "pull": lambda g, width, **o: pull(g, **o),
    "push": lambda g, width, **o: push(g, **o),
    "cb_push_edgelist": lambda g, width, **o: blocked(g, width, **o),
    "cb_push_csr": lambda g, width, **o: blocked(g, width, storage="csr", **o),
    "cb_pull": lambda g, width, **o: blocked(g, width, direction="pull", **o),
    "cb_2d": lambda g, width, **o: blocked(g, width, grid=(width, width), **o),
    "pb": binned,
    "dpb": binned_fixed,
}

SUMS: dict[str, Callable[..., Sums]] = {
    "pull": lambda g, width, **o: pull_sums(g, **o),
    "pull_delivered": lambda g, width, **o: pull_sums(g, broadcast_bytes=0, **o),
    "push": lambda g, width, **o: push_sums(g, **o),
    "push_uncombined": lambda g, width, **o: push_sums(g, combine=False, **o),
    "cb": blocked_sums,
    "cb_csr": lambda g, width, **o: blocked_sums(g, width, storage="csr", **o),
    "cb_pull": lambda g, width, **o: blocked_sums(g, width, direction="pull", **o),
    "cb_2d": lambda g, width, **o: blocked_sums(g, width, grid=(width, width), **o),
    "pb": binned_sums,
    "pb_packed": lambda g, width, **o: binned_sums(g, width, packed=True, **o),
    "dpb": fixed_sums,
    "dpb_single": lambda g, width, **o: fixed_sums(g, width, wire="float", **o),
}
