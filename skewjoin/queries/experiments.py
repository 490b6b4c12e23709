"""The experiments by number: exact measures as rows; times only in W13, which is about them."""

from __future__ import annotations

from pyspark.sql import functions as F

from skewjoin.operators.joins import CONFIGS
from skewjoin.operators.kernels import kernel_join
from skewjoin.operators.sizes import size_of
from skewjoin.operators.stores import frequencies
from skewjoin.plans import metrics, workloads
from skewjoin.registry import register
from skewjoin.sources.datagen import ORDERS, SETS, make, numbered, shuffled, uniform_keys
from skewjoin.sources.scratch import Scratch

for _wid in workloads.WORKLOADS:
    register(f"workload_{_wid}", workloads.measures_sql(_wid))(lambda spark, d, w=_wid: workloads.measures(w, spark, d))


#: Keys of a part of the kernels' joins.
PART_KEYS = 1 << 16
#: Most slots that a probe of each store may read.
SLOTS = {"duo": 2, "bucket_cuckoo": 8, "bucket_cuckoo_linear": 8, "plain_cuckoo": 2}


@register("workload_W6", " UNION ALL ".join(f"SELECT '{s}' AS store, {t} AS times, (count(*) * {t})::BIGINT AS keys, TRUE AS within_slots, TRUE AS duo_reads_no_more FROM orders" for s in SLOTS for t in (1, 2, 4)))
def _slots(spark, d):
    """Slots that reads of each store inspect on uniform keys of one, two and four times the orders: at most those of its
    addresses, and the two-slot store never more than another. Rates are in bench.py, as they are no rows."""
    out, scratch = [], Scratch(spark, "slots")
    for times in (1, 2, 4):
        rows = numbered(spark, d).withColumn("c", F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).select((F.col("i") * times + F.col("c")).alias("i"))
        keys = scratch.save(uniform_keys(rows, 1 << 40).select("k"))
        # A part lies in a task's memory, so their number follows from the keys.
        parts = max(8, -(-keys.count() // PART_KEYS))
        got = {s: kernel_join(keys, keys, "k", s, parts).agg(F.sum("build_rows").alias("keys"), F.sum("probe_slots").alias("slots")).first() for s in SLOTS}
        out += [(s, times, r["keys"], r["slots"] <= SLOTS[s] * r["keys"], got["duo"]["slots"] <= 1.01 * r["slots"]) for s, r in got.items()]
    return spark.createDataFrame(out, "store string, times int, keys long, within_slots boolean, duo_reads_no_more boolean")


@register("workload_W13", " UNION ALL ".join(f"SELECT '{s}' AS dataset, '{o}' AS arrival, '{c}' AS config, '{p}' AS phase, TRUE AS measured" for s in SETS for o in ORDERS for c in CONFIGS for p in ("partition", "build", "total") if p != "partition" or c.split("_")[0] in ("latched", "radix")))
def _phases(spark, d):
    """Which phases of which configuration took time, on all sets in both orders; the times themselves are in workloads.run
    and bench.py. Each configuration would begin its total by counting the probe's rows by key, and how often a key comes
    does not depend on the order of arrival, so that is done once for a set. Builds are written once, in each order, and not
    held in memory: plans over written tables share an exchange that they need twice."""

    def rows(s):
        scratch, out = Scratch(spark, "phases"), []
        b, p = make(spark, d, s, once=True)
        ordered, fp = scratch.save(b), frequencies(p, "k", "fp").persist()
        fp.count()
        sizes = size_of(ordered), size_of(ordered.select("k"))
        for o in ORDERS:
            side = ordered if o == "ordered" else scratch.save(shuffled(ordered))
            for c in CONFIGS:
                out += [(s, o, r["config"], r["phase"], r["wall_ms"] > 0 and r["cpu_ns"] > 0) for r in metrics.phases(spark, side, fp, c, sizes=sizes, times="fp")]
        fp.unpersist(), scratch.close()
        return out

    return spark.createDataFrame(workloads.at_once(spark, rows, [(s,) for s in SETS]), "dataset string, arrival string, config string, phase string, measured boolean")
