"""The experiments, by number: which sets, orders and configurations, and which measures come out."""

from __future__ import annotations

from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from skewjoin.functions.hashing import duo_buckets
from skewjoin.operators import duo
from skewjoin.operators.joins import ALL_CONFIGS, CONFIGS, CONFIGS_LEGACY, hash_join
from skewjoin.operators.stores import frequencies
from skewjoin.plans import cost, locality
from skewjoin.plans.metrics import averaged, phases, shuffle_penalty
from skewjoin.sources.datagen import ORDERS, make, make_sql

SCHEMA = "wid string, dataset string, arrival string, config string, phase string, measure string, value double"


@dataclass(frozen=True)
class Workload:
    sets: tuple[str, ...]
    orders: tuple[str, ...] = ("ordered",)
    configs: tuple[str, ...] = tuple(CONFIGS)


WORKLOADS = {
    "W1": Workload(("sequential_1n", "gauss_mn", "zipf_mn"), ORDERS, tuple(CONFIGS_LEGACY)),
    "W2": Workload(("gauss_mn", "zipf_mn"), ("ordered",), ("shared_chain", "shared_vec")),
    "W3": Workload(("sequential_1n",), ("ordered",), ("shared_chain", "shared_vec")),
    "W7": Workload(("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn")),
    "W8": Workload(("sequential_1n", "near_repeat_1n", "gauss_mn", "zipf_mn"), ("shuffled",)),
    "W9": Workload(("sequential_1n", "gauss_1n", "zipf_1n"), ORDERS),
    "W10": Workload(("gauss_mk", "zipf_mk"), ORDERS),
    "W11": Workload(("zipf_1n",), ORDERS, ("shared_vec", "shared_duo")),
    "W12": Workload(("sequential_1n", "gauss_1n", "zipf_1n"), ORDERS),
}
#: Page-table entries of the three platforms compared; processors themselves cannot be varied here.
TLB_ENTRIES = {"modern": 64, "older_quad": 16, "older_eight": 32}


#: Tasks that the cores of a platform stand for in W12.
CORES = (1, 2, 4, 8)
PARTS, BUCKETS, TASKS = 16, 1024, 8
#: Sets whose measures are taken at the same time.
AT_ONCE = 2


def one(df: DataFrame, name: str) -> int:
    return int(df.first()[name] or 0)


def set_measures(probe: DataFrame, fp: DataFrame) -> dict[str, int]:
    """Exact measures of a data set that all configurations share; fp: the probe's frequencies."""
    far = locality.far_jumps(probe, locality.modulo_address("k", 16 * BUCKETS), 256)
    return {"probes": one(fp.agg(F.sum("fp").alias("n")), "n"), "far_jumps": one(far, "far")}


def store_measures(build: DataFrame, fp: DataFrame, store: str) -> dict[str, int]:
    """Exact measures of a store on a data set, whatever the partitioning.

    Cuckoo lookups depend on where eviction leaves a key; what is exact of them is that no probe reads a third slot.
    """
    if store != "duo":
        lookups = cost.observed_chain if store == "chain" else cost.observed_vecchain
        return {"lookups": one(lookups(build, fp, "k", BUCKETS, "fp"), "lookups")}
    layout, shape = duo.duo_build_local(build, "k")
    layout.persist()
    beyond = duo.duo_probe(layout, fp, shape=shape).agg(F.sum(F.when(F.col("lookups") > 2, F.col("fp")).otherwise(0)).alias("n"))
    out = {"lookups_beyond_two": one(beyond, "n"), "first_table_keys": one(cost.first_table_balance(build, "k").where("tbl = 0"), "keys")}
    layout.unpersist()
    return out


def config_measures(build: DataFrame, fp: DataFrame, config: str) -> dict[str, int]:
    """Exact measures of one configuration besides its store's: rows of its own join, balance of its partitioning."""
    partitioning, store = ALL_CONFIGS[config]
    join = hash_join(build.select("k", "b_val"), fp, "k", store=store, partitioning=partitioning, output="count", parts=PARTS, times="fp")
    out = {"pairs": one(join, "pairs")}
    if partitioning == "latched":
        out["largest_part"] = one(cost.latch_share(build, "k", PARTS), "largest")
    if partitioning == "private":
        out["fragments"] = one(cost.fragments(build, "k", PARTS * 16, TASKS), "fragments")
    return out


def side_by_side(spark: SparkSession, f: Callable[[str, str], list[tuple]], sets: tuple[str, ...], orders: tuple[str, ...]) -> list[tuple]:
    """Rows of f for each set and order, AT_ONCE at a time, as many of their jobs are too small to keep a cluster busy.

    Each call runs in a thread with local properties of its own, so job groups stay apart.
    """
    return at_once(spark, f, [(name, order) for name in sets for order in orders])


def at_once(spark: SparkSession, f: Callable[..., list[tuple]], calls: list[tuple]) -> list[tuple]:
    """Rows of f for each call's arguments, in their order; see side_by_side."""
    with ThreadPoolExecutor(AT_ONCE) as pool:
        running = [pool.submit(inheritable_thread_target(spark)(f), *args) for args in calls]
        return [row for call in running for row in call.result()]


def measures(wid: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """(dataset, arrival, config, measure, value) of one experiment, all exact: the same rows as measures_sql()."""
    w = WORKLOADS[wid]

    def rows(name: str, order: str) -> list[tuple]:
        build, probe = make(spark, sf_dir, name, order)
        build, probe = build.persist(), probe.select("k", "ord").persist()
        fp = frequencies(probe, "k", "fp").persist()
        out = [(name, order, "all", k, v) for k, v in set_measures(probe, fp).items()]
        probe.unpersist()  # what follows asks for frequencies
        stores = {s: store_measures(build, fp, s) for s in dict.fromkeys(ALL_CONFIGS[c][1] for c in w.configs)}
        for config in w.configs:
            out += [(name, order, config, k, v) for k, v in (config_measures(build, fp, config) | stores[ALL_CONFIGS[config][1]]).items()]
        if wid == "W12":
            out += [(name, order, "latched_vec", f"largest_part_{c}_cores", one(cost.latch_share(build, "k", c), "largest")) for c in CORES]
        build.unpersist(), fp.unpersist()
        return out

    return spark.createDataFrame(side_by_side(spark, rows, w.sets, w.orders), "dataset string, arrival string, config string, measure string, value long")


def measures_sql(wid: str) -> str:
    """The rows of measures() by other means: plain joins and windows over the sets' own SQL."""
    w, parts = WORKLOADS[wid], []
    share = "(SELECT max(c) FROM (SELECT count(*) AS c FROM build, rg GROUP BY greatest(0, least({p} - 1, floor((k - low) * {p} / (high - low + 1)::DOUBLE)))))"
    for name in w.sets:
        for order in w.orders:
            rows = [("all", "probes", "(SELECT count(*) FROM probe)"), ("all", "far_jumps", "(SELECT coalesce(sum((abs(a - b) >= 256)::INTEGER), 0) FROM (SELECT k % 16384 AS a, lag(k % 16384) OVER (ORDER BY ord) AS b FROM probe))")]
            for config in w.configs:
                partitioning, store = ALL_CONFIGS[config]
                rows.append((config, "pairs", "(SELECT coalesce(sum(f::HUGEINT * fp), 0) FROM bf JOIN pf USING (k))"))
                if store == "duo":
                    rows += [(config, "lookups_beyond_two", "0"), (config, "first_table_keys", "(SELECT count(*) FROM bf WHERE k & 1 = 0)")]
                elif store == "chain":
                    rows.append((config, "lookups", f"(SELECT coalesce(sum(fp::HUGEINT * n), 0) FROM pf JOIN (SELECT k % {BUCKETS} AS bucket, sum(f) AS n FROM bf GROUP BY 1) ON pf.k % {BUCKETS} = bucket)"))
                else:
                    rows.append((config, "lookups", f"(SELECT coalesce(sum(fp::HUGEINT * pos), 0) FROM pf JOIN (SELECT k, row_number() OVER (PARTITION BY k % {BUCKETS} ORDER BY first) AS pos FROM bf) USING (k))"))
                if partitioning == "latched":
                    rows.append((config, "largest_part", share.format(p=PARTS)))
                if partitioning == "private":
                    rows.append((config, "fragments", f"(SELECT count(*) FROM (SELECT DISTINCT floor(ord * {TASKS} / (SELECT max(ord) + 1 FROM build)::DOUBLE) AS task, k % {PARTS * 16} AS part FROM build))"))
            if wid == "W12":
                rows += [("latched_vec", f"largest_part_{c}_cores", share.format(p=c)) for c in CORES]
            body = " UNION ALL ".join(f"SELECT '{name}' AS dataset, '{order}' AS arrival, '{c}' AS config, '{m}' AS measure, {v}::BIGINT AS value" for c, m, v in rows)
            sets = make_sql(name, order) + ", bf AS (SELECT k, count(*) AS f, min(ord) AS first FROM build GROUP BY k), pf AS (SELECT k, count(*) AS fp FROM probe GROUP BY k), rg AS (SELECT min(k) AS low, max(k) AS high FROM build)"
            parts.append(f"SELECT * FROM ({sets} {body})")
    return " UNION ALL ".join(parts)


def run(wid: str, spark: SparkSession, sf_dir: str, repeats: int = 3) -> DataFrame:
    """(wid, dataset, arrival, config, phase, measure, value): times of this machine, means of several runs, with the
    penalty of shuffling by configuration and the page misses of W11 and W12."""
    w, out, wall = WORKLOADS[wid], [], {}
    for name in w.sets:
        for order in w.orders:
            build, probe = (d.persist() for d in make(spark, sf_dir, name, order))
            if wid in ("W11", "W12"):
                buckets = duo_buckets(build.select("k").distinct().count())
                for platform, entries in TLB_ENTRIES.items() if wid == "W12" else [("modern", 64)]:
                    for config, address, page in (("shared_vec", locality.modulo_address("k", 4 * buckets), 256), ("shared_duo", locality.duo_address("k", buckets), 64)):
                        misses = one(locality.lru_misses(probe, address, page, entries).agg(F.sum("misses").alias("m")), "m")
                        out.append((wid, name, order, config, "probe", f"page_misses_{platform}", float(misses)))
            for config in w.configs:
                runs = [phases(spark, build, probe, config) for _ in range(repeats)]
                for i, row in enumerate(runs[0]):
                    for measure in ("wall_ms", "cpu_ns", "shuffle_bytes"):
                        got = averaged([r[i][measure] for r in runs])
                        out += [(wid, name, order, config, row["phase"], f"{measure}_{k}", float(v)) for k, v in got.items()]
                        wall[name, order, config, row["phase"], measure] = got["mean"]
                if order == "shuffled" and (name, "ordered", config, "total", "wall_ms") in wall:
                    penalty = shuffle_penalty({"wall_ms": wall[name, "ordered", config, "total", "wall_ms"]}, {"wall_ms": wall[name, order, config, "total", "wall_ms"]})
                    out.append((wid, name, order, config, "total", "shuffle_penalty", penalty))
            build.unpersist(), probe.unpersist()
    return spark.createDataFrame(out, SCHEMA)
