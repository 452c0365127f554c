"""The experiments as tables: experiment, parameter, method, counter, value.

Counters don't depend on the machine; cpu_us is the searches' CPU time in their tasks, bytes an estimate of what they held. Sizes are those
of the published ranges. Lists that one worker can't hold are searched by partitions of their objects, whose counters are summed. Run one with

    python -m planrank.workloads k_sweep /root/testdata/sf0.1
"""

from __future__ import annotations

import sys
from collections.abc import Callable, Iterable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from planrank.operators import baselines, fold
from planrank.plans import costlists
from planrank.sources import offers
from planrank.store import kept

K = 20
KS = (20, 80, 160, 320, 640, 1280)
OBJECTS = (10_000, 50_000, 100_000, 500_000, 1_000_000)
SUPPLIERS = (8, 32, 128, 512, 2048)
#: The size of generated relations where another parameter varies, and the partitions in which these are searched.
DEFAULT_OBJECTS, DEFAULT_SUPPLIERS, PARTITIONS = 100_000, 128, 8
METHODS = (("chain", {}), ("split", {}))
LITERAL = (("frontier", {"cap": "k"}), *METHODS)


def _table(name: str, parts: Iterable[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, [df.select(F.lit(name).alias("experiment"), F.col("parameter").cast("double").alias("parameter"), "method", "counter", "value") for df in parts])


def _at(parameter: float, df: DataFrame) -> DataFrame:
    return df.withColumn("parameter", F.lit(float(parameter)))


def _generated(s: SparkSession, d: str, k: int, objects: int = DEFAULT_OBJECTS, suppliers: int = DEFAULT_SUPPLIERS, weighted: bool = False) -> DataFrame:
    """Lists over the classes of lineitem's rows, which are read once."""
    return offers.lined_lists(kept(offers.lines(s, d, objects)), suppliers, k, weighted, 4 * PARTITIONS)


def _over_k(name: str, lists: DataFrame, partitions: int = 1) -> DataFrame:
    """Chain and split search over all lists, and the partition fold by tenths, whose bytes and entries are those of its largest part."""
    own = fold.sweep(lists, KS, METHODS, partitions)
    tenths = fold.sweep(lists, KS, (("chain", {}),), 10).where("counter IN ('cpu_us', 'entries_largest', 'pushed')")
    return _table(name, [own, tenths.withColumn("method", F.lit("fold"))])


def small_comparison(s: SparkSession, d: str) -> DataFrame:
    """All methods and the rank joins over a few objects, which is what rank joins bear; k varies."""
    few = costlists.build(offers.sampled(offers.part_suppliers(s, d), 6, 6), unique=True)
    ks = (5, 20, 80)
    joins = [_at(k, baselines.baseline_counters(few, k, n, f)) for k in ks for n, f in (("ripple", baselines.ripple), ("partial", baselines.partial_best_first))]
    return _table("small_comparison", [fold.sweep(few, ks, LITERAL), *joins])


def small_comparison_5000(s: SparkSession, d: str) -> DataFrame:
    """The searches over 5,000 classes of lines; k varies."""
    ks = (5, 20, 80)
    return _table("small_comparison_5000", [fold.sweep(_generated(s, d, max(ks), 5_000, 100), ks, LITERAL)])


def partition_sweep(s: SparkSession, d: str) -> DataFrame:
    """Local results that the fold makes in vain, and entries that the largest partition holds, by the fraction of objects in a partition."""
    lists = costlists.build(offers.part_suppliers(s, d), k=K, unique=True)

    def one(p: int) -> DataFrame:
        held = fold.assign_parts(lists, p).groupBy("part_id").agg(F.count("*").alias("n")).agg(F.max("n").alias("value"))
        return _at(1 / p, fold.wasted(lists, K, p).unionByName(held.select(F.lit("fold").alias("method"), F.lit("entries_held").alias("counter"), "value")))

    return _table("partition_sweep", [one(p) for p in (160, 80, 40, 20, 10, 5)])


def k_sweep(s: SparkSession, d: str) -> DataFrame:
    """Searches over real lists as k grows: parts."""
    return _over_k("k_sweep", costlists.build(offers.part_suppliers(s, d), k=max(KS), unique=True))


def k_sweep_short_lists(s: SparkSession, d: str) -> DataFrame:
    """The same where lists are soon exhausted: users."""
    return _over_k("k_sweep_short_lists", costlists.build(offers.user_events(s, d), k=max(KS), unique=True))


def k_sweep_vectors(s: SparkSession, d: str) -> DataFrame:
    """The same over dense lists: vectors."""
    return _over_k("k_sweep_vectors", costlists.build(offers.vector_labels(s, d), k=max(KS), unique=True))


def k_sweep_generated(s: SparkSession, d: str) -> DataFrame:
    """The same over generated lists of the default size."""
    return _over_k("k_sweep_generated", _generated(s, d, max(KS)), PARTITIONS)


def weights(s: SparkSession, d: str, kind: str = "uniform") -> DataFrame:
    """Searches over weighted lists as k grows."""
    rows = offers.part_suppliers(s, d)
    return _over_k(f"weights_{kind}", costlists.build(rows, offers.weights(s, d, kind), max(KS), "weight", unique=True))


def weights_zipf(s: SparkSession, d: str) -> DataFrame:
    return weights(s, d, "zipf")


def weights_generated(s: SparkSession, d: str) -> DataFrame:
    return _over_k("weights_generated", _generated(s, d, max(KS), weighted=True), PARTITIONS)


def object_sweep(s: SparkSession, d: str, sizes: tuple[int, ...] = OBJECTS) -> DataFrame:
    """Searches over generated lists as objects grow."""
    return _table("object_sweep", [_at(n, fold.sweep(_generated(s, d, K, n), (K,), METHODS, PARTITIONS)) for n in sizes])


def supplier_sweep(s: SparkSession, d: str, sizes: tuple[int, ...] = SUPPLIERS) -> DataFrame:
    """Entries held, and time, rise until there are k suppliers and stay then."""
    return _table("supplier_sweep", [_at(n, fold.sweep(_generated(s, d, K, suppliers=n), (K,), METHODS, PARTITIONS)) for n in sizes])


def _workers(name: str, lists: DataFrame) -> DataFrame:
    return _table(name, [_at(m, df) for m in (1, 2, 3, 4) for df in (fold.sweep(lists, (K,), METHODS, m).drop("parameter"), fold.final_counters(lists, K, m))])


def workers(s: SparkSession, d: str) -> DataFrame:
    """Local searches of 1 to 4 workers, by chain and split search, and the final one: time of the slowest, and entries, which stay the same in all."""
    return _workers("workers", costlists.build(offers.part_suppliers(s, d), k=K, unique=True))


def workers_generated(s: SparkSession, d: str) -> DataFrame:
    """The same over generated lists of the default size."""
    return _workers("workers_generated", _generated(s, d, K))


EXPERIMENTS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "weights_uniform": weights,
    **{
        f.__name__: f
        for f in (small_comparison, small_comparison_5000, partition_sweep, k_sweep, k_sweep_short_lists, k_sweep_vectors, k_sweep_generated, weights_zipf, weights_generated, object_sweep, supplier_sweep, workers, workers_generated)
    },
}

if __name__ == "__main__":
    session = SparkSession.builder.master("local[*]").config("spark.ui.enabled", "false").config("spark.driver.memory", "8g").config("spark.sql.optimizer.windowGroupLimitThreshold", "10000").getOrCreate()
    table = EXPERIMENTS[sys.argv[1]](session, sys.argv[2])
    table.groupBy("experiment", "parameter", "counter").pivot("method").agg(F.first("value")).orderBy("counter", "parameter").show(200, truncate=False)
