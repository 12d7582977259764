"""Cost measures, replica plans and strategy advice."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FLOAT, ID = 4, 8


@dataclass(frozen=True)
class Shape:
    """Counts of one minibatch: nodes V0..Vk and edges E1..Ek, feature and hidden widths, machines, copies."""

    nodes: tuple[int, ...]
    edges: tuple[int, ...]
    f: int
    h: int
    n: int
    classes: int = 0
    copies_f: int = 1
    copies_g: int = 1

    @property
    def k(self) -> int:
        return len(self.edges)

    def width(self, layer: int) -> int:
        return self.classes or self.h if layer == self.k else self.h


def feature_pull(s: Shape, local_discount: bool = False) -> float:
    return s.nodes[0] * s.f * FLOAT * ((1 - 1 / s.n) if local_discount else 1)


def partial_pull(s: Shape) -> float:
    """Partials pulled from the other slice groups: features in c copies leave n / c groups."""
    return (s.n / s.copies_f - 1) * s.nodes[1] * s.h * FLOAT


def error_push(s: Shape) -> float:
    return partial_pull(s)


def block_push(s: Shape) -> float:
    return (s.n / s.copies_f - 1) * s.edges[0] * 2 * ID


def structure_pull(s: Shape) -> float:
    return sum(s.edges) * 2 * ID * (1 - s.copies_g / s.n)


def weight_sync(s: Shape, parameters: int) -> float:
    return 2 * (s.n - 1) / s.n * parameters * FLOAT


def rows(s: Shape) -> list[tuple[str, str, str, int]]:
    """(strategy, phase, what, bytes) of one minibatch under every strategy."""
    upper = sum(2 * s.width(i - 1) * s.width(i) for i in range(2, s.k + 1))
    first = 2 * s.f * s.h
    all_layers = sum((s.n - 1) * s.nodes[i] * s.width(i) * FLOAT for i in range(1, s.k + 1))
    cuts = sum(s.nodes[i] * (s.f if i == 0 else s.h) * (1 - 1 / s.n) * FLOAT for i in range(s.k))
    out = [
        ("pull", "structure", "blocks", structure_pull(s)), ("pull", "forward", "features", feature_pull(s)), ("pull", "backward", "weights", weight_sync(s, first + upper)),
        ("hybrid", "structure", "blocks", structure_pull(s)), ("hybrid", "forward", "block1", block_push(s)), ("hybrid", "forward", "partials", partial_pull(s)),
        ("hybrid", "backward", "errors", error_push(s)), ("hybrid", "backward", "weights", weight_sync(s, upper)),
        ("all_layers", "structure", "blocks", structure_pull(s)), ("all_layers", "forward", "partials", all_layers), ("all_layers", "backward", "errors", all_layers),
        ("full_batch", "forward", "cut_rows", cuts), ("full_batch", "backward", "cut_rows", cuts), ("full_batch", "backward", "weights", weight_sync(s, first + upper)),
    ]
    return [(a, b, c, round(d)) for a, b, c, d in out]


def compare(spark: SparkSession, s: Shape) -> DataFrame:
    """Sums by strategy and phase, with sub-totals."""
    df = spark.createDataFrame(rows(s), "strategy string, phase string, what string, bytes long")
    return df.rollup("strategy", "phase").agg(F.sum("bytes").alias("total_bytes"))


def gat_forms(s: Shape, heads: int, width: int) -> dict[str, float]:
    """Forward bytes of attention form A (merge vectors at V0) and B (scalars at V0, vectors at V1, softmax sent back)."""
    a = (s.n - 1) * s.nodes[0] * heads * width * FLOAT
    b = ((s.n - 1) * (2 * heads * s.nodes[0] + heads * width * s.nodes[1]) + s.edges[0] * heads) * FLOAT
    return {"A": a, "B": b}


def break_even(s: Shape, backward: bool = True) -> float:
    """Hidden width at which partials (and error push) weigh as much as features."""
    return s.nodes[0] * s.f / ((s.n / s.copies_f - 1) * s.nodes[1] * (2 if backward else 1))


def activation_ratio(s: Shape) -> float:
    return s.nodes[1] * s.h / (s.nodes[0] * s.f)


def choose(s: Shape) -> str:
    """The strategy that moves fewer bytes for layer 1."""
    return "hybrid" if partial_pull(s) + error_push(s) < feature_pull(s) else "pull"


def transfer_seconds(n_bytes: float, gbps: float = 10.0) -> float:
    return n_bytes * 8 / (gbps * 1e9)


def fan_in(s: Shape) -> float:
    """Partial bytes that one owner pulls: grows with the number of machines."""
    return (s.n - 1) * s.nodes[1] / s.n * s.h * FLOAT


def rounds(strategy: str, k: int = 2) -> int:
    """Communications of a minibatch before weight synchronisation."""
    return {"pull": 1, "hybrid": 3, "all_layers": 2 * k, "full_batch": 2 * k}[strategy]


def step_memory(s: Shape, stash: int = 4) -> float:
    """Bytes of a step: features or activations of every layer, blocks, stashed weights."""
    acts = s.nodes[0] * s.f + sum(s.nodes[i] * s.width(i) for i in range(1, s.k + 1))
    weights = 2 * s.f * s.h + sum(2 * s.h * s.width(i) for i in range(2, s.k + 1))
    return acts * FLOAT + sum(s.edges) * 2 * ID + stash * weights * FLOAT


def layer1_work(s: Shape) -> float:
    return s.nodes[1] * s.f * s.h / s.n


def resident(g_bytes: float, f_bytes: float, copies_g: int, copies_f: int, working: float = 0.0) -> float:
    return g_bytes * copies_g + f_bytes * copies_f + working


def fits(needed: float, budget: float) -> bool:
    """Whether a strategy holds its workload; False is the out-of-memory verdict."""
    return needed <= budget


def plan_copies(n: int, memory: float, g_bytes: float, f_bytes: float, working: float = 0.0, prefer: str = "saving", caps: tuple[int, int] | None = None, savings: tuple[float, float] = (1.0, 1.0)) -> tuple[int, int]:
    """(copies of structure, copies of features) by a greedy plan over ``n`` equal machines.

    One copy of each is spread over all machines.  Then, while all fits, the one that saves more bytes per byte of memory ("saving", from
    ``savings``) or the preferred one ("structure", "features") grows to the next number of copies that divides ``n``.
    """
    room = n * (memory - working)
    copies, size = {"structure": 1, "features": 1}, {"structure": g_bytes, "features": f_bytes}
    cap = dict(zip(copies, caps or (n, n), strict=True))
    if sum(size.values()) > room:
        raise MemoryError("one copy of each does not fit")
    gain = {"structure": savings[0] / max(g_bytes, 1), "features": savings[1] / max(f_bytes, 1)}
    order = sorted(copies, key=lambda k: (-gain[k], k)) if prefer == "saving" else [prefer, *(k for k in copies if k != prefer)]
    for kind in order:
        for c in [d for d in range(2, n + 1) if n % d == 0 and d <= cap[kind]]:
            if sum(size[k] * (c if k == kind else copies[k]) for k in copies) <= room:
                copies[kind] = c
    return copies["structure"], copies["features"]


def measured(events: DataFrame) -> DataFrame:
    """(shuffle_bytes, wait_ms, run_ms, tasks) from an event log read as JSON lines."""
    m = F.col("`Task Metrics`")
    ends = events.where(F.col("Event") == "SparkListenerTaskEnd")
    return ends.agg(F.sum(m["Shuffle Write Metrics"]["Shuffle Bytes Written"]).alias("shuffle_bytes"), F.sum(m["Shuffle Read Metrics"]["Fetch Wait Time"]).alias("wait_ms"), F.sum(m["Executor Run Time"]).alias("run_ms"), F.count("*").alias("tasks"))


def busy(events: DataFrame, cores: int) -> DataFrame:
    """Busy share, blocked share and peak: task run time less fetch wait over cores times wall time."""
    m, i = F.col("`Task Metrics`"), F.col("`Task Info`")
    t = events.where(F.col("Event") == "SparkListenerTaskEnd").select(m["Executor Run Time"].alias("run"), F.coalesce(m["Shuffle Read Metrics"]["Fetch Wait Time"], F.lit(0)).alias("wait"), i["Launch Time"].alias("a"), i["Finish Time"].alias("b"))
    wall = F.greatest(F.max("b") - F.min("a"), F.lit(1))
    return t.agg((F.sum(F.col("run") - F.col("wait")) / (wall * cores)).alias("busy"), (F.sum("wait") / F.greatest(F.sum("run"), F.lit(1))).alias("blocked"), F.count("*").alias("tasks"))
