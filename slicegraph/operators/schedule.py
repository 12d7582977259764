"""Pipelined schedule: static order, dependencies, delay, simulated and real overlap."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark import InheritableThread
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: The four phases of a minibatch, each ended by a communication, and the cycle in which each runs after its batch opens.
PHASES = (("M_FWD", 0), ("D_FWD", 1), ("D_BWD", 1), ("M_BWD", 2))


def cycles(n_batches: int, in_flight: int = 3) -> list[list[tuple[int, list[str]]]]:
    """(batch, its phases in order) of every cycle.  Steady cycle c: M_FWD of c, both D phases of c - 1, M_BWD of c - 2; with one in flight, a batch is a cycle."""
    if in_flight == 1:
        return [[(b, [p for p, _ in PHASES])] for b in range(n_batches)]
    out = []
    for cycle in range(n_batches + 2):
        work: dict[int, list[str]] = {}
        for phase, late in PHASES:
            if 0 <= cycle - late < n_batches:
                work.setdefault(cycle - late, []).append(phase)
        out.append(list(work.items()))
    return out


def static_order(n_batches: int, in_flight: int = 3) -> list[tuple[int, int, str]]:
    """(slot, batch, phase): the cycles laid end to end."""
    flat = [(b, p) for cycle in cycles(n_batches, in_flight) for b, phases in cycle for p in phases]
    return [(slot, b, p) for slot, (b, p) in enumerate(flat)]


def static_schedule(spark: SparkSession, n_batches: int, in_flight: int = 3) -> DataFrame:
    return spark.createDataFrame(static_order(n_batches, in_flight), "slot int, batch int, phase string")


def checked(schedule: DataFrame) -> DataFrame:
    """(batch, ordered, span): whether a batch's phases stand in order, and over how many slots."""
    step = F.element_at(F.create_map(*[F.lit(x) for i, (p, _) in enumerate(PHASES) for x in (p, i)]), F.col("phase"))
    after = F.lag("step").over(Window.partitionBy("batch").orderBy("slot"))
    rows = schedule.withColumn("step", step).withColumn("before", after)
    return rows.groupBy("batch").agg(F.bool_and(F.col("before").isNull() | (F.col("before") == F.col("step") - 1)).alias("ordered"), (F.max("slot") - F.min("slot") + 1).alias("span"))


def delays(schedule: DataFrame, delay: int = 3) -> DataFrame:
    """(batch, version, committed, age): the weight version a batch reads, and its age at the batch's own update."""
    order = F.row_number().over(Window.orderBy("slot")) - 1
    updates = schedule.where("phase = 'M_BWD'").select("batch", order.cast("int").alias("committed"))
    version = F.greatest(F.col("committed") - delay, F.lit(0))
    return updates.select("batch", version.alias("version"), "committed", (F.col("committed") - version).alias("age"))


def observed_delays(schedule: DataFrame) -> DataFrame:
    """(batch, version, committed, age) read off the slots: updates before a batch's M_FWD and before its own M_BWD.

    A single order over a batch's few slots; nothing here assumes what the age should be.
    """
    commits = schedule.where("phase = 'M_BWD'").select(F.col("slot").alias("done"))
    own = schedule.groupBy("batch").agg(F.min(F.when(F.col("phase") == "M_FWD", F.col("slot"))).alias("reads"), F.max(F.when(F.col("phase") == "M_BWD", F.col("slot"))).alias("writes"))
    seen = own.join(commits, F.col("done") < F.col("writes"), "left").groupBy("batch").agg(F.count(F.when(F.col("done") < F.col("reads"), 1)).alias("version"), F.count("done").alias("committed"))
    return seen.select("batch", "version", "committed", (F.col("committed") - F.col("version")).alias("age"))


def simulate(durations: dict[str, tuple[float, float]], n_batches: int, in_flight: int = 3) -> float:
    """Finish time of all batches, given (compute, communication) seconds of each phase.

    One compute device and one network, both in schedule order; a phase starts when its batch's previous communication is over.
    """
    device = network = 0.0
    ready = dict.fromkeys(range(n_batches), 0.0)
    for _, batch, phase in static_order(n_batches, in_flight):
        compute, send = durations[phase]
        device = max(device, ready[batch]) + compute
        network = max(network, device) + send
        ready[batch] = network
        if in_flight == 1:
            device = network
    return network


def run(spark: SparkSession, batches: list[Callable[[str, object], object]], in_flight: int = 3) -> list[object]:
    """Follow the static order: the batches of a cycle run their phases at once on driver threads, in job groups and pools of their own, and a cycle ends before the next begins.

    A batch is a function (phase, state) -> state.  It is called with "OPEN" in the cycle of its M_FWD before any phase of that cycle starts, so what
    it reads there (a weight version) is that of its slot, whatever the threads do; at most one batch commits in a cycle.
    """
    sc, state, failed = spark.sparkContext, [None] * len(batches), []

    def work(i: int, phases: list[str]) -> None:
        try:
            sc.setLocalProperty("spark.scheduler.pool", f"batch{i % in_flight}")
            sc.setJobGroup(f"batch-{i}", f"minibatch {i}")
            for phase in phases:
                state[i] = batches[i](phase, state[i])
        except BaseException as e:  # noqa: BLE001 - raised again below
            failed.append(e)

    for cycle in cycles(len(batches), in_flight):
        for i, phases in cycle:
            if phases[0] == PHASES[0][0]:
                state[i] = batches[i]("OPEN", None)
        threads = [InheritableThread(target=work, args=todo) for todo in cycle]
        for t in threads:
            t.start()
        for t in threads:
            t.join()
        if failed:
            raise failed[0]
    return state


def prefetch(make: Callable[[int], object], n: int, depth: int = 1):
    """Yield ``make(0..n-1)`` while the next ``depth`` are being made: a sampler that runs ahead of its trainer."""
    with ThreadPoolExecutor(depth) as pool:
        ahead = [pool.submit(make, i) for i in range(min(depth, n))]
        for i in range(n):
            if i + depth < n:
                ahead.append(pool.submit(make, i + depth))
            yield ahead[i].result()


def profiled(measure: Callable[[int], float], choices: tuple[int, ...] = (1, 2, 3)) -> int:
    """The number in flight that measures fastest: a hook for schedules made from a profile."""
    return min(choices, key=measure)
