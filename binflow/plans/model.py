"""Closed-form traffic of each strategy in cache lines per iteration.

The formulas are SQL expressions over the columns n (vertices), k (edges per vertex), b (words per line), c (words of cache)
and r (blocks or bins), so they run as columns of any parameter table. Streams carry their direction.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

MISS = "greatest(0e0, 1e0 - c / n)"
# (strategy, stream, direction) -> lines
STREAMS: dict[tuple[str, str, str], str] = {}
for _s, _adj, _idx in (("pull", "k * n / b", "2e0 * n / b"), ("push", "k * n / b", "2e0 * n / b"), ("cb_csr", "k * n / b", "2e0 * r * n / b"), ("cb_edgelist", "2e0 * k * n / b", "0e0"), ("pb", "k * n / b", "2e0 * n / b"), ("dpb", "k * n / b", "2e0 * n / b")):
    STREAMS[_s, "adjacency", "read"] = _adj
    STREAMS[_s, "index", "read"] = _idx
STREAMS |= {
    ("pull", "source", "read"): f"k * n * {MISS}", ("pull", "sum", "read"): "n / b", ("pull", "score", "write"): "n / b",
    ("push", "source", "read"): "n / b", ("push", "sum", "read"): f"k * n * {MISS}", ("push", "sum", "write"): f"k * n * {MISS}", ("push", "score", "write"): "n / b",
    ("cb_csr", "source", "read"): "r * n / b", ("cb_csr", "sum", "read"): "n / b", ("cb_csr", "score", "write"): "n / b",
    ("cb_edgelist", "source", "read"): "r * n / b", ("cb_edgelist", "sum", "read"): "n / b", ("cb_edgelist", "score", "write"): "n / b",
    ("pb", "source", "read"): "n / b", ("pb", "bin", "write"): "2e0 * k * n / b", ("pb", "bin", "read"): "2e0 * k * n / b", ("pb", "score", "write"): "n / b",
    ("dpb", "source", "read"): "n / b", ("dpb", "bin", "write"): "k * n / b", ("dpb", "bin", "read"): "2e0 * k * n / b", ("dpb", "score", "write"): "n / b",
}
STRATEGIES = ("pull", "push", "cb_csr", "cb_edgelist", "pb", "dpb")


def lines(strategy: str, direction: str | None = None) -> str:
    """SQL for the strategy's lines, of one direction or of both."""
    return "(" + " + ".join(e for (s, _, d), e in STREAMS.items() if s == strategy and direction in (None, d)) + ")"


def check(c_words: int, width: int) -> None:
    """The blocking formulas assume that a slice fits in the cache."""
    if width >= c_words:
        raise ValueError("a slice must be smaller than the cache")


def grid(spark, points: list[tuple[str, float, float, float, float, float]]) -> DataFrame:
    """A parameter table (graph, n, k, b, c, r) of doubles."""
    return spark.createDataFrame(points, "graph string, n double, k double, b double, c double, r double")


def totals(params: DataFrame, strategies=STRATEGIES, digits: int = 4) -> DataFrame:
    """graph and parameters, then reads, writes and total of each strategy."""
    cols = [F.round(F.expr(lines(s, d)), digits).alias(f"{s}_{d or 'total'}{'s' if d else ''}") for s in strategies for d in ("read", "write", None)]
    return params.select(*params.columns, *cols)


def ledger(params: DataFrame, digits: int = 4) -> DataFrame:
    """graph, strategy, stream, direction, lines: one row for each stream."""
    rows = F.array(*[F.struct(F.lit(s).alias("strategy"), F.lit(t).alias("stream"), F.lit(d).alias("direction"), F.round(F.expr(e), digits).alias("lines")) for (s, t, d), e in STREAMS.items()])
    return params.select("graph", F.explode(rows).alias("_l")).select("graph", "_l.*")


# Condition under which the first strategy moves at most as many lines as the second, and the same from the totals.
BREAK_EVENS = {
    "dpb_pull": f"b * {MISS} >= 3e0",
    "dpb_cb_edgelist": "r >= 2e0 * k + 2e0",
    "pb_pull": f"b * {MISS} >= 4e0",
    "pb_cb_edgelist": "r >= 3e0 * k + 2e0",
    "dpb_cb_csr": "3e0 * r >= 3e0 * k + 2e0",
}


def break_evens(params: DataFrame) -> DataFrame:
    return params.select(*params.columns, *[F.expr(e).alias(f"{name}_wins") for name, e in BREAK_EVENS.items()])


ADVICE = (
    f"CASE WHEN {lines('pull')} <= {lines('dpb')} AND {lines('pull')} <= least({lines('cb_csr')}, {lines('cb_edgelist')}) THEN 'pull' "
    f"WHEN {lines('dpb')} <= least({lines('cb_csr')}, {lines('cb_edgelist')}) THEN 'dpb' "
    f"WHEN {lines('cb_edgelist')} <= {lines('cb_csr')} THEN 'cb_edgelist' ELSE 'cb_csr' END"
)


def advise(params: DataFrame) -> DataFrame:
    """The strategy of least modelled traffic: pull when values stay cached, blocks when vertices are few or dense, bins else."""
    return params.select(*params.columns, F.expr(ADVICE).alias("advice"))


def advise_with_locality(params: DataFrame, miss: str) -> DataFrame:
    """The same with a measured miss rate (column ``miss``) instead of the uniform estimate."""
    return params.select(*params.columns, F.expr(ADVICE.replace(MISS, miss)).alias("advice"))
