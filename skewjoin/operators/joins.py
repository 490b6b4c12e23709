"""Hash joins: a store, a partitioning, an output mode.

Build sides with value vectors have one row for each key, so Spark's own hash relation holds one entry for each
key and rows are expanded after the match, not before. `count`, `by_key` and `factorized` outputs never expand.
"""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from skewjoin.functions.hashing import bucket_of
from skewjoin.operators import duo, partitioning
from skewjoin.operators.partitioning import DIGIT1, DIGIT2, PART, PREFIX, TASK_BYTES
from skewjoin.operators.sizes import BROADCAST_BYTES, BROADCAST_ROWS, Size, size_of
from skewjoin.operators.stores import frequencies, inline_values, payload_of, vectorize
from skewjoin.sources.scratch import Scratch

STORES = ("chain", "vecchain", "duo", "spark")
PARTITIONINGS = ("shared", "latched", "private", "radix")
OUTPUTS = ("pairs", "factorized", "count", "by_key")
HOWS = ("inner", "left", "right", "full", "semi", "anti")
#: (partitioning, store) of the five configurations compared, and of the four earlier ones.
CONFIGS = {"shared_vec": ("shared", "vecchain"), "shared_duo": ("shared", "duo"), "latched_vec": ("latched", "vecchain"), "private_vec": ("private", "vecchain"), "radix_vec": ("radix", "vecchain")}
CONFIGS_LEGACY = {"shared_chain": ("shared", "chain"), "latched_chain": ("latched", "chain"), "private_chain": ("private", "chain"), "radix_chain": ("radix", "chain")}
CONFIGS_CROSS = {"latched_duo": ("latched", "duo"), "private_duo": ("private", "duo"), "radix_duo": ("radix", "duo")}
ALL_CONFIGS = CONFIGS | CONFIGS_LEGACY | CONFIGS_CROSS
#: Vectors of hot keys are cut into chunks of about so many values where the build side is not broadcast.
CHUNK = 4096
BUCKET, COUNT, VECTOR, CHUNKED = "_sj_bucket", "_sj_f", "_sj_vv", "_sj_chunk"


@dataclass(frozen=True)
class JoinSpec:
    """What a join is asked for. parts, bits and max_len follow from the build's size where they are None.

    max_len: vectors are cut beyond so many values, 0: never; None: those of keys with more than CHUNK rows and more
    than a quarter of a task's share, if the build is not broadcast. times: see hash_join.
    """

    on: str
    how: str = "inner"
    store: str = "vecchain"
    partitioning: str = "shared"
    output: str = "pairs"
    buckets: int = 1024
    parts: int | None = None
    bits: tuple[int, int] | None = None
    max_len: int | None = None
    times: str | None = None


def broadcast_if_small(side: DataFrame, source: DataFrame, rows: int = BROADCAST_ROWS, limit: int = BROADCAST_BYTES) -> DataFrame:
    """Marks a side for broadcast if what it was made from is counted to be small enough, else see placed_hint."""
    return placed_hint(side, size_of(source, limit), rows, limit)


def placed_hint(side: DataFrame, size: Size, rows: int = BROADCAST_ROWS, limit: int = BROADCAST_BYTES) -> DataFrame:
    """Broadcast for a counted small side; a shuffled hash relation where a task's share fits; else Spark's sorted join."""
    if size.small(rows, limit):
        return F.broadcast(side)
    tasks = int(side.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return side.hint("shuffle_hash") if size.bytes <= 2 * tasks * TASK_BYTES else side


def sized(spec: JoinSpec, size: Size) -> JoinSpec:
    """The numbers that a spec leaves open: tasks and hash bits from the build's bytes, no chunks in a small build."""
    bits = partitioning.radix_bits(size.bytes)
    return replace(
        spec,
        parts=spec.parts or max(16, -(-size.bytes // TASK_BYTES)),
        bits=spec.bits or (max(3, bits[0]), max(3, bits[1])),
        max_len=0 if spec.max_len is None and size.small() else spec.max_len,
    )


def divided(build: DataFrame, probe: DataFrame, spec: JoinSpec, deal: tuple[bool, bool] = (True, True)) -> tuple[DataFrame, DataFrame, list[str]]:
    """Both sides after the partition phase, and the partition columns; deal: which sides' rows move at once."""
    if spec.partitioning == "latched":
        bounds = partitioning.key_range(build, spec.on)
        b, p = (partitioning.latched(d, spec.on, bounds, spec.parts, x) for d, x in zip((build, probe), deal))
        return b, p, [PART]
    if spec.partitioning == "private":
        return partitioning.private(build, spec.on, spec.parts), partitioning.private(probe, spec.on, spec.parts), [PART]
    if spec.partitioning == "radix":
        b, p = (partitioning.radix(d, spec.on, spec.bits, x) for d, x in zip((build, probe), deal))
        return b, p, [DIGIT1, DIGIT2]
    return build, probe, []


def item_of(values: list[str]) -> Column:
    return F.struct(*values) if values else F.struct(F.lit(1).alias(f"{PREFIX}row"))


def entries(build: DataFrame, keys: list[str], spec: JoinSpec, values: list[str] | None) -> DataFrame:
    """One row for each key (and chunk): keys, how many rows, and their vector unless no values are asked for."""
    build = build.where(F.col(spec.on).isNotNull())
    count = F.count(F.lit(1)).alias(COUNT)
    if values is None:
        return build.groupBy(*keys).agg(count)
    item = item_of(values)
    by = list(keys)
    if spec.max_len != 0:
        build = chunked(build, spec, item)
        by.append(CHUNKED)
    return build.groupBy(*by).agg(count, F.array_sort(F.collect_list(item)).alias(VECTOR))


def chunked(build: DataFrame, spec: JoinSpec, item: Column) -> DataFrame:
    """Adds a chunk number that spreads the rows of hot keys by a hash of their payload.

    With a given max_len every longer vector is cut. Without, a key is hot if it has more than CHUNK rows and more than
    a quarter of a task's share: at most four keys for each task, so the broadcast of their list is bounded.
    """
    on = spec.on
    sizes = build.groupBy(F.col(on).alias(f"{PREFIX}k")).agg(F.count(F.lit(1)).alias(f"{PREFIX}n"))
    if spec.max_len:
        hot = sizes.where(F.col(f"{PREFIX}n") > spec.max_len)
    else:
        tasks = int(build.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        share = sizes.agg((F.sum(f"{PREFIX}n") / (4 * tasks)).alias(f"{PREFIX}share"))
        hot = F.broadcast(sizes.join(F.broadcast(share)).where((F.col(f"{PREFIX}n") > CHUNK) & (F.col(f"{PREFIX}n") > F.col(f"{PREFIX}share"))).drop(f"{PREFIX}share"))
    spread = F.pmod(F.xxhash64(item), F.ceil(F.col(f"{PREFIX}n") * 2 / (spec.max_len or CHUNK)).cast("long"))
    out = build.join(hot, build[on] == hot[f"{PREFIX}k"], "left").withColumn(CHUNKED, F.coalesce(spread, F.lit(0)).cast("int"))
    return out.drop(f"{PREFIX}k", f"{PREFIX}n")


def looked_up(build: DataFrame, probe: DataFrame, spec: JoinSpec, size: Size, values: list[str] | None, how: str) -> DataFrame:
    """Probe's columns with COUNT (and VECTOR) of the key's entry; chains and plain rows have an entry for each build row
    with the build's own columns in place of VECTOR.

    how: as in Spark's joins; for right and full the key column is that of whichever side is there.
    """
    on = spec.on
    probe_columns = [c for c in probe.columns if c != on]
    if spec.store == "duo":
        return duo_looked_up(build, probe, spec, size, values, how)
    rows = spec.store in ("chain", "spark")
    # Where a range of a large build falls into few tasks, these place whole vectors that all tasks have gathered.
    gathered = spec.partitioning == "latched" and not rows and not size.small()
    b, p, cols = divided(build, probe, spec, (not gathered, True))
    if rows:
        side = b.select(*cols, on, *(values or []), F.lit(1).cast("long").alias(COUNT))
        if spec.partitioning == "shared" and spec.store == "chain":
            side, p = (d.withColumn(BUCKET, chain_bucket(d, on, spec.buckets)) for d in (side, p))
            cols = [BUCKET]
    else:
        side = entries(b, [*cols, on], spec, values).drop(CHUNKED)
        if gathered:
            side = side.repartitionById(spec.parts, PART)
    if spec.partitioning != "shared":
        side = side.hint("shuffle_hash")
    elif spec.store != "spark":
        side = placed_hint(side, size)
    kinds = {"semi": "left_semi", "anti": "left_anti"}
    joined = p.join(side, [*cols, on], kinds.get(how, how))
    if how in kinds:
        return joined.select(on, *probe_columns)
    joined = joined.select(on, *probe_columns, *(c for c in side.columns if c not in (*cols, on)))
    if how in ("right", "full") and not rows:
        joined = joined.unionByName(nameless(build, spec, values), allowMissingColumns=True)
    return joined


def chain_bucket(df: DataFrame, on: str, buckets: int) -> Column:
    """Modulo for whole numbers, a hash for other keys."""
    whole = df.schema[on].dataType.typeName() in ("byte", "short", "integer", "long")
    return bucket_of(F.col(on), buckets) if whole else F.pmod(F.xxhash64(on), F.lit(buckets)).cast("long")


def nameless(build: DataFrame, spec: JoinSpec, values: list[str] | None) -> DataFrame:
    """Entries of the build rows with a null key, one row each, for right and full joins."""
    rows = build.where(F.col(spec.on).isNull())
    if values is None:
        counted = rows.agg(F.count(F.lit(1)).alias(COUNT)).where(F.col(COUNT) > 0)
        return counted.select(F.lit(None).cast(build.schema[spec.on].dataType).alias(spec.on), COUNT)
    return rows.select(spec.on, F.lit(1).cast("long").alias(COUNT), F.array(item_of(values)).alias(VECTOR))


def duo_looked_up(build: DataFrame, probe: DataFrame, spec: JoinSpec, size: Size, values: list[str] | None, how: str) -> DataFrame:
    """Lookups at two addresses of local cuckoo stores, one store for each partition of the variant."""
    on = spec.on
    probe_columns = [c for c in probe.columns if c != on]
    b, p, cols = divided(build, probe, spec, (False, False))
    if not cols:
        parts = duo.parts_for(build.sparkSession, size)
        b, p = (d.withColumn(PART, duo.part_of(on, parts)) for d in (b, p))
    elif cols == [PART]:
        parts = spec.parts
    else:
        parts = 1 << sum(spec.bits)
        b, p = (d.withColumn(PART, (F.col(DIGIT1) * (1 << spec.bits[1]) + F.col(DIGIT2)).cast("int")).drop(*cols) for d in (b, p))
    shape = duo.Shape(parts, duo.buckets_for(size, parts if spec.partitioning != "latched" else 1), duo.whole(build, on))
    store = duo.stored(entries(b, [PART, on], spec, values), on, shape)
    small = size.small()
    # A small store is made once, as both lookups share its exchange; a large one is written once.
    store = store if small else Scratch(build.sparkSession, "duo_store").save(store)
    held = [COUNT, *([VECTOR] if values is not None else [])]
    found = duo.two_lookups(store, p, on, shape, held, broadcast=small and not cols)
    hit = F.col(COUNT).isNotNull()
    if how == "semi":
        return found.where(hit).select(on, *probe_columns)
    if how == "anti":
        return found.where(~hit).select(on, *probe_columns)
    out = (found.where(hit) if how in ("inner", "right") else found).select(on, *probe_columns, *held)
    if how in ("right", "full"):
        rest = store.join(probe.select(on).distinct(), on, "left_anti").select(on, *held)
        out = out.unionByName(rest, allowMissingColumns=True).unionByName(nameless(build, spec, values), allowMissingColumns=True)
    return out


def checked(build: DataFrame, probe: DataFrame, spec: JoinSpec) -> None:
    for value, known in ((spec.store, STORES), (spec.partitioning, PARTITIONINGS), (spec.output, OUTPUTS), (spec.how, HOWS)):
        if value not in known:
            raise ValueError(f"{value!r} is none of {known}")
    both = set(build.columns) & set(probe.columns) - {spec.on}
    if both and spec.how not in ("semi", "anti") and spec.output in ("pairs", "factorized"):
        raise ValueError(f"columns of both sides: {sorted(both)}")
    if spec.times and spec.output not in ("count", "by_key"):
        raise ValueError("times is for counts")
    if used := [c for c in (*build.columns, *probe.columns) if c.startswith(PREFIX)]:
        raise ValueError(f"reserved names: {used}")
    if spec.output == "factorized" and spec.how not in ("semi", "anti") and {"f", "vv"} & set(probe.columns):
        raise ValueError("factorized output names its columns f and vv")


def advised(build: DataFrame, spec: JoinSpec, stats: DataFrame | None, order: str | None) -> JoinSpec:
    """The spec with the advisor's store and partitioning where it says "auto"; an explicit choice stays."""
    from skewjoin.plans import advisor, profile

    if stats is None:
        # Keys of other types are profiled by a hash, which has neither an order nor a dense range.
        key = F.col(spec.on) if duo.whole(build, spec.on) else F.shiftrightunsigned(F.xxhash64(spec.on), 2)
        key = F.when(F.col(spec.on).isNotNull(), key)
        numbered = build.select(key.alias("_key"), (F.col(order) if order else F.monotonically_increasing_id()).alias("_order"))
        stats = profile.profile(numbered, "_key", "_order")
    pick = advisor.choose(stats)
    return replace(
        spec,
        store=pick.store if spec.store == "auto" else spec.store,
        partitioning=pick.partitioning if spec.partitioning == "auto" else spec.partitioning,
        max_len=pick.max_len if spec.max_len is None else spec.max_len,
    )


def hash_join(build: DataFrame, probe: DataFrame, on: str, how: str = "inner", store: str = "vecchain", partitioning: str = "shared", output: str = "pairs", stats: DataFrame | None = None, order: str | None = None, size: Size | None = None, **more) -> DataFrame:
    """Joins probe with build on a column both have.

    how: inner, left (all probe rows), right (all build rows), full, semi, anti (probe rows with and without match).
    store, partitioning: as named in STORES and PARTITIONINGS; "auto" for either takes the advisor's choice from `stats`
    (a row of profile.profile of the build) or from a profile made here, with `order` as the column of arrival.
    output: pairs (key, probe columns, build columns), factorized (the rows with their number of values f and the
    unexpanded vector vv, both null without a match), count (one row: pairs, the number of rows that `pairs` would have),
    by_key (key and its number of rows). A chain or a plain join has a vector of one value for each build row, and a
    chunked vector a row for each chunk. For count and by_key `times` may name a column of the probe that says how many
    rows each of its rows stands for: a side that several joins ask is then counted once. `size` is the build's (of its keys
    alone for counts, semi and anti joins) where it is known; it is counted here otherwise. Semi and anti joins return probe
    rows for pairs and factorized alike.
    Null keys match nothing. Column names besides the key must differ between the sides and not start with "_sj_".
    """
    spec = JoinSpec(on, how, store, partitioning, output, **more)
    if "auto" in (store, partitioning):
        spec = advised(build, spec, stats, order)
    checked(build, probe, spec)
    keys_only = output in ("count", "by_key") or how in ("semi", "anti")
    if keys_only:
        build = build.select(on)
    size = size or size_of(build)
    spec = sized(spec, size)
    if output in ("count", "by_key"):
        return counted(build, probe, spec, size)
    if keys_only:
        return looked_up(build, probe, spec, size, None, how).select(*probe.columns)
    values = payload_of(build, [on], None)
    columns = [on, *(c for c in probe.columns if c != on)]
    joined = looked_up(build, probe, spec, size, values, how)
    if spec.store in ("chain", "spark"):
        if output == "pairs":
            return joined.select(*columns, *values)
        one = F.when(F.col(COUNT).isNotNull(), F.array(item_of(values)))
        return joined.select(*columns, F.col(COUNT).alias("f"), one.alias("vv"))
    if output == "factorized":
        return joined.select(*columns, F.col(COUNT).alias("f"), F.col(VECTOR).alias("vv"))
    return inline_values(joined.select(*columns, VECTOR), VECTOR, outer=how != "inner").select(*columns, *values)


def counted(build: DataFrame, probe: DataFrame, spec: JoinSpec, size: Size) -> DataFrame:
    """Numbers of rows without expansion: frequencies of both sides meet once for each key (chains: once for each build row)."""
    on, times = spec.on, f"{PREFIX}fp"
    fp = probe.select(on, F.col(spec.times).cast("long").alias(times)) if spec.times else frequencies(probe, on, times)
    both = looked_up(build, fp, spec, size, None, spec.how)
    if spec.how in ("semi", "anti"):
        rows = F.col(times)
    else:
        rows = F.coalesce(F.col(COUNT), F.lit(1)).cast("decimal(19,0)") * F.coalesce(F.col(times), F.lit(1)).cast("decimal(19,0)")
    pairs = F.sum(rows.cast("decimal(38,0)")).cast("decimal(38,0)")
    if spec.output == "by_key":
        return both.groupBy(on).agg(pairs.cast("long").alias("pairs"))
    return both.agg(F.coalesce(pairs, F.lit(0)).cast("long").alias("pairs"))


def factorized(build: DataFrame, probe: DataFrame, on: str, b_val: str, p_val: str) -> DataFrame:
    """count, sum of products, min and max of sums, and mean of products over the unexpanded join: one row.

    Aggregates of a product of sides split into aggregates of each side by key.
    """
    side = lambda d, v, x: d.groupBy(on).agg(F.count(F.lit(1)).alias(f"n{x}"), F.sum(v).alias(f"s{x}"), F.min(v).alias(f"l{x}"), F.max(v).alias(f"h{x}"))
    both = side(build, b_val, "b").join(side(probe, p_val, "p"), on)
    wide = lambda c: F.col(c).cast("decimal(19,0)")
    one = both.agg(
        F.sum(wide("nb") * wide("np")).cast("decimal(38,0)").alias("n"),
        F.sum(wide("sb") * wide("sp")).cast("decimal(38,0)").alias("product_sum"),
        F.min(F.col("lb") + F.col("lp")).alias("least_sum"),
        F.max(F.col("hb") + F.col("hp")).alias("largest_sum"),
    )
    mean = F.col("product_sum").cast("double") / F.nullif(F.col("n"), F.lit(0)).cast("double")
    return one.select(F.col("n").cast("long").alias("pairs"), "product_sum", "least_sum", "largest_sum", mean.alias("product_mean"))


def factorized_by(build: DataFrame, probe: DataFrame, on: str, b_val: str, by: Column) -> DataFrame:
    """(g, pairs, b_sum, b_mean) of the join grouped by an expression of the probe side: a rollup of unexpanded vectors."""
    b = build.groupBy(on).agg(F.count(F.lit(1)).alias("_n"), F.sum(b_val).alias("_s"))
    p = probe.groupBy(on, by.alias("g")).agg(F.count(F.lit(1)).alias("_fp"))
    wide = lambda c: F.col(c).cast("decimal(19,0)")
    both = p.join(b, on).groupBy("g").agg(F.sum(wide("_n") * wide("_fp")).cast("long").alias("pairs"), F.sum(wide("_s") * wide("_fp")).cast("long").alias("b_sum"))
    return both.withColumn("b_mean", F.col("b_sum").cast("double") / F.col("pairs").cast("double"))


def null_safe_join(build: DataFrame, probe: DataFrame, on: str) -> DataFrame:
    """Equal keys match and null matches null."""
    b = vectorize(build, on)
    columns = [on, *(c for c in probe.columns if c != on)]
    joined = probe.join(b.withColumnRenamed(on, "_k"), F.col(on).eqNullSafe(F.col("_k")))
    return inline_values(joined.select(*columns, "vv"))


def null_safe_counts(build: DataFrame, probe: DataFrame, on: str) -> DataFrame:
    """(key, pairs) of the null-safe join without expansion: a hot null key costs one row of each side."""
    b, p = frequencies(build, on).withColumnRenamed(on, "_k"), frequencies(probe, on, "fp")
    pairs = F.col("f").cast("decimal(19,0)") * F.col("fp").cast("decimal(19,0)")
    return p.join(b, F.col(on).eqNullSafe(F.col("_k"))).select(on, pairs.cast("long").alias("pairs"))


def residual_join(build: DataFrame, probe: DataFrame, on: str, keep) -> DataFrame:
    """An equi-join with a further predicate, which runs inside the vector before it is expanded.

    keep(value) -> condition on a vector's element; it may use probe columns.
    """
    b = vectorize(build, on)
    columns = [on, *(c for c in probe.columns if c != on)]
    return inline_values(probe.join(b, on).select(*columns, F.filter("vv", keep).alias("vv")))


def range_join(points: DataFrame, spans: DataFrame, at: str, low: str, high: str, width: int) -> DataFrame:
    """Points with low <= point < high, by bands of `width`: an equi-join on bands, then the exact test."""
    p = points.withColumn("_band", F.floor(F.col(at) / width).cast("long"))
    s = spans.where(F.col(low) < F.col(high)).withColumn("_band", F.explode(F.sequence(F.floor(F.col(low) / width).cast("long"), F.floor((F.col(high) - 1) / width).cast("long"))))
    return p.join(s, "_band").where((F.col(at) >= F.col(low)) & (F.col(at) < F.col(high))).drop("_band")


def as_of_join(events: DataFrame, states: DataFrame, on: str, event_time: str, state_time: str, values: list[str]) -> DataFrame:
    """Each event with the values of the last state at or before it, null before the first: one sort of both sides."""
    from pyspark.sql import Window

    kept = F.struct(*values)
    e = events.select("*", F.col(event_time).alias("_t"), F.lit(1).alias("_side"), F.lit(None).cast(states.select(kept.alias("x")).schema["x"].dataType).alias("_v"))
    s = states.select(on, F.col(state_time).alias("_t"), F.lit(0).alias("_side"), kept.alias("_v"))
    both = e.unionByName(s, allowMissingColumns=True)
    last = F.last("_v", ignorenulls=True).over(Window.partitionBy(on).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return both.withColumn("_last", last).where("_side = 1").select(*events.columns, *(F.col(f"_last.{v}").alias(v) for v in values))
