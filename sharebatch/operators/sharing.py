"""Several group-by jobs as one plan.

Every function takes the common input and jobs over it and returns (job_id, key, agg): the key as text, the aggregate
as double.  Rows of a job are those the job gives alone; a job without a matching tuple has no row.

Inside, keys keep their types in slots (``k_int``, ``k_str``, ``k_dbl``), and integer values are summed exactly.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from sharebatch.plans.jobs import JobSpec, Matches, common_conjuncts, condition, conjunction, sharing_level

SLOTS = {"int": ("k_int", "bigint"), "string": ("k_str", "string"), "double": ("k_dbl", "double")}
#: Jobs with one bit each in a signed 64-bit word.
WORD_BITS = 63
#: Expressions over more jobs than this in one stage no longer compile to one method; such groups are cut.
MAX_GROUP = 96


def _any(predicates: list[Column]) -> Column:
    return reduce(lambda a, b: a | b, predicates)


def _aggregate(name: str, v: Column) -> Column:
    return {"sum": F.sum(v), "count": F.count(v), "min": F.min(v), "max": F.max(v), "avg": F.sum(v)}[name]


def _finish(name: str, total: Column, n: Column) -> Column:
    return (total.cast("double") / n) if name == "avg" else total.cast("double")


def _slots(job: JobSpec, used: list[str]) -> list[Column]:
    return [
        (F.expr(job.map.key).cast(SLOTS[kind][1]) if kind == job.map.key_type else F.lit(None).cast(SLOTS[kind][1])).alias(SLOTS[kind][0]) for kind in used
    ]


def _key_text(key: Column, kind: str) -> Column:
    return key.cast("string") if kind != "int" else key.cast("bigint").cast("string")


# One job.


def run_one(df: DataFrame, job: JobSpec, combine: bool = True, partitions: int | None = None) -> DataFrame:
    """A job alone.  Without ``combine`` every tuple is shuffled before it is aggregated."""
    rows = df.where(job.filter).select(F.expr(job.map.key).alias("k"), F.expr(job.map.value).alias("v"))
    if not combine:
        rows = rows.repartition(*([partitions] if partitions else []), "k")
    out = rows.groupBy("k").agg(_aggregate(job.reduce.aggregate, F.col("v")).alias("t"), F.count("v").alias("n"))
    return out.select(F.lit(job.job_id).alias("job_id"), _key_text(F.col("k"), job.map.key_type).alias("key"), _finish(job.reduce.aggregate, F.col("t"), F.col("n")).alias("agg"))


def run_separately(df: DataFrame, jobs: list[JobSpec], combine: bool = True) -> DataFrame:
    """The baseline: every job scans the input for itself."""
    return reduce(DataFrame.unionByName, [run_one(df, j, combine) for j in jobs])


# Shared scan.


def tag_tuples(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Wrapper map: (job_id, key slots, v), one row for each job that accepts the input row.

    The disjunction stands above the generator, so that it reaches the scan.
    """
    used = [k for k in SLOTS if any(j.map.key_type == k for j in jobs)]
    emits = [
        F.when(j.predicate, F.struct(F.lit(j.job_id).alias("job_id"), *_slots(j, used), F.expr(j.map.value).cast("bigint").alias("v"))) for j in jobs
    ]
    kept = df.where(_any([j.filter for j in jobs]))
    return kept.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


def dispatch_single(tagged: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Wrapper reduce: group on tag and key; every tuple goes to the one job of its tag."""
    slots = [c for c in tagged.columns if c.startswith("k_")]
    asked = {j.reduce.aggregate for j in jobs}
    sums = {name: _aggregate(name, F.col("v")).alias(f"a_{name}") for name in sorted(asked | {"count"})}
    out = tagged.groupBy("job_id", *slots).agg(*sums.values())
    agg = reduce(
        lambda acc, j: acc.when(F.col("job_id") == j.job_id, _finish(j.reduce.aggregate, F.col(f"a_{j.reduce.aggregate}"), F.col("a_count"))),
        jobs[1:],
        F.when(F.col("job_id") == jobs[0].job_id, _finish(jobs[0].reduce.aggregate, F.col(f"a_{jobs[0].reduce.aggregate}"), F.col("a_count"))),
    )
    return out.select("job_id", F.coalesce(*[F.col(s).cast("string") for s in slots]).alias("key"), agg.alias("agg"))


def share_scan(df: DataFrame, jobs: list[JobSpec], combine: bool = True, partitions: int | None = None) -> DataFrame:
    tagged = tag_tuples(df, jobs)
    if not combine:
        slots = [c for c in tagged.columns if c.startswith("k_")]
        # one exchange on the grouping key: the aggregate below it finds its rows together
        tagged = tagged.repartition(*([partitions] if partitions else []), "job_id", *slots)
    return dispatch_single(tagged, jobs)


def share_grouping_sets(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Jobs with one filter and different keys: Expand is the shared scan, the grouping id is the tag."""
    if len({j.map.filters for j in jobs}) != 1:
        raise ValueError("grouping sets need equal filters")
    names = list(dict.fromkeys(j.map.key for j in jobs))
    values = list(dict.fromkeys(j.map.value for j in jobs))
    rows = df.where(jobs[0].filter).select(
        *[F.expr(k).alias(f"k{i}") for i, k in enumerate(names)], *[F.expr(v).cast("bigint").alias(f"v{i}") for i, v in enumerate(values)]
    )
    wanted = sorted({(values.index(j.map.value), j.reduce.aggregate) for j in jobs} | {(i, "count") for i in range(len(values))})
    keys = [F.col(f"k{i}") for i in range(len(names))]
    out = rows.groupingSets([[k] for k in keys], *keys).agg(
        F.grouping_id().alias("gid"), *[_aggregate(a, F.col(f"v{i}")).alias(f"{a}_{i}") for i, a in wanted]
    )
    emits = []
    for j in jobs:
        k, v = names.index(j.map.key), values.index(j.map.value)
        # the id has a bit for every key that is not grouped by, first key highest
        gid = (1 << len(names)) - 1 - (1 << (len(names) - 1 - k))
        agg = _finish(j.reduce.aggregate, F.col(f"{j.reduce.aggregate}_{v}"), F.col(f"count_{v}"))
        row = F.struct(F.lit(j.job_id).alias("job_id"), _key_text(F.col(f"k{k}"), j.map.key_type).alias("key"), agg.alias("agg"))
        emits.append(F.when(F.col("gid") == gid, row))
    return out.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


# Shared output.


def mask_words(jobs: list[JobSpec], predicates: dict[int, Column] | None = None) -> list[Column]:
    """Bit masks of the accepting jobs, 63 jobs in a word."""
    words = []
    for at in range(0, len(jobs), WORD_BITS):
        part = jobs[at : at + WORD_BITS]
        bits = [F.when(predicates[j.job_id] if predicates else j.predicate, F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint")) for i, j in enumerate(part)]
        words.append(reduce(lambda a, b: a.bitwiseOR(b), bits))
    return words


def _has_bit(i: int) -> Column:
    return F.col(f"mask{i // WORD_BITS}").bitwiseAND(F.lit(1 << (i % WORD_BITS)).cast("bigint")) != 0


def mask_tuples(df: DataFrame, jobs: list[JobSpec], predicates: dict[int, Column] | None = None) -> DataFrame:
    """Wrapper map of shared output: (k, v, mask words), one row for every input row that any job accepts."""
    if len({j.map.signature for j in jobs}) != 1:
        raise ValueError("shared output needs equal keys and values")
    job = jobs[0]
    masks = mask_words(jobs, predicates)
    if not any(isinstance(c, Matches) for j in jobs for c in j.map.where):
        df = df.where(_any([j.filter for j in jobs]))  # comparisons reach the scan; patterns would only be tested twice
    rows = df.select(F.expr(job.map.key).alias("k"), F.expr(job.map.value).cast("bigint").alias("v"), *[m.alias(f"mask{i}") for i, m in enumerate(masks)])
    return rows.where(_any([F.col(f"mask{i}") != 0 for i in range(len(masks))]))


def dispatch_multi(masked: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Wrapper reduce of shared output: a tuple feeds each job whose bit is set."""
    columns = []
    for i, j in enumerate(jobs):
        v = F.when(_has_bit(i), F.col("v"))
        columns += [F.count_if(_has_bit(i)).alias(f"m{i}"), _aggregate(j.reduce.aggregate, v).alias(f"a{i}"), F.count(v).alias(f"n{i}")]
    return _per_job(masked.groupBy("k").agg(*columns), jobs)


def _per_job(wide: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """From one row per key to one per job and key; a job that accepted nothing has none."""
    emits = [
        F.when(
            F.col(f"m{i}") > 0,
            F.struct(
                F.lit(j.job_id).alias("job_id"), _key_text(F.col("k"), j.map.key_type).alias("key"), _finish(j.reduce.aggregate, F.col(f"a{i}"), F.col(f"n{i}")).alias("agg")
            ),
        )
        for i, j in enumerate(jobs)
    ]
    return wide.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


def share_output(df: DataFrame, jobs: list[JobSpec], combine: bool = True, partitions: int | None = None) -> DataFrame:
    """Shared tuples travel once, with a bit for each job that accepts them."""
    masked = mask_tuples(df, jobs)
    if combine:
        # equal keys and masks are one row, whatever the jobs: sums and counts of a mask serve each of its jobs
        return _combined(masked, jobs)
    return dispatch_multi(masked.repartition(*([partitions] if partitions else []), "k"), jobs)


def _combined(masked: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    words = [c for c in masked.columns if c.startswith("mask")]
    parts = masked.groupBy("k", *words).agg(F.sum("v").alias("s"), F.count("v").alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi"), F.count("*").alias("m"))
    columns = []
    for i, j in enumerate(jobs):
        of = {"sum": F.sum, "avg": F.sum, "count": F.sum, "min": F.min, "max": F.max}[j.reduce.aggregate]
        on = {"sum": "s", "avg": "s", "count": "n", "min": "lo", "max": "hi"}[j.reduce.aggregate]
        hit = _has_bit(i)
        columns += [F.sum(F.when(hit, F.col("m"))).alias(f"m{i}"), of(F.when(hit, F.col(on))).alias(f"a{i}"), F.sum(F.when(hit, F.col("n"))).alias(f"n{i}")]
    return _per_job(parts.groupBy("k").agg(*columns), jobs)


def share_filtered_agg(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Shared output in its native form: one group-by with a filter for each job's aggregate."""
    job = jobs[0]
    rows = df.where(_any([j.filter for j in jobs])).select(
        F.expr(job.map.key).alias("k"), F.expr(job.map.value).cast("bigint").alias("v"), *[j.predicate.alias(f"p{i}") for i, j in enumerate(jobs)]
    )
    columns = []
    for i, j in enumerate(jobs):
        v = F.when(F.col(f"p{i}"), F.col("v"))
        columns += [F.count_if(F.col(f"p{i}")).alias(f"m{i}"), _aggregate(j.reduce.aggregate, v).alias(f"a{i}"), F.count(v).alias(f"n{i}")]
    return _per_job(rows.groupBy("k").agg(*columns), jobs)


def share_key_filters(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Filters that read the grouping key alone commute with the aggregate: test each distinct key once."""
    job = jobs[0]
    asked = sorted({j.reduce.aggregate for j in jobs} | {"count"})
    keyed = df.groupBy(F.expr(job.map.key).alias(job.map.key)).agg(*[_aggregate(a, F.expr(job.map.value).cast("bigint")).alias(f"a_{a}") for a in asked])
    emits = [
        F.when(
            j.predicate,
            F.struct(
                F.lit(j.job_id).alias("job_id"),
                _key_text(F.col(job.map.key), j.map.key_type).alias("key"),
                _finish(j.reduce.aggregate, F.col(f"a_{j.reduce.aggregate}"), F.col("a_count")).alias("agg"),
            ),
        )
        for j in jobs
    ]
    return keyed.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


# Shared map functions.


def share_map(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Equal filters run once; then one stream where the emissions agree, else one per key."""
    if len({j.map.signature for j in jobs}) == 1:
        return share_filtered_agg(df, jobs)
    return share_grouping_sets(df, jobs)


def share_map_parts(df: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Common conjuncts first, each job's own conjuncts on what is left."""
    common, rest = common_conjuncts(jobs)
    own = {i: conjunction(c) for i, c in rest.items()}
    narrowed = df.where(condition(common)).where(_any([condition(c) for c in rest.values()]))
    if len({j.map.signature for j in jobs}) == 1:
        return _combined(mask_tuples(narrowed, jobs, own), jobs)
    return share_scan(narrowed, jobs)


def merge_emissions(df: DataFrame, emits: list[tuple[int, Column]]) -> DataFrame:
    """(k, v, occ, mask) for maps that emit several pairs from a row, in one scan and without a shuffle.

    ``emits``: job number from 0 and its array of structs (k, v).  A job's repeats of a pair are numbered; equal pairs
    of the same number are one tuple with several bits, so every job gets back its own multiset.  All of it happens
    inside the row, on its arrays.
    """

    def numbered(pairs: Column) -> Column:
        earlier = lambda p, at: F.size(F.filter(F.slice(pairs, 1, at), lambda q: q.eqNullSafe(p)))
        return F.transform(pairs, lambda p, at: F.struct(p["k"].alias("k"), p["v"].alias("v"), (F.when(at > 0, earlier(p, at)).otherwise(0) + 1).alias("occ")))

    rows = df.select(*[numbered(F.coalesce(pairs, F.array())).alias(f"e{i}") for i, pairs in emits])
    every = F.array_distinct(F.concat(*[F.col(f"e{i}") for i, _ in emits]))
    bit = lambda i, t: F.when(F.exists(f"e{i}", lambda x: x.eqNullSafe(t)), F.lit(1 << i).cast("bigint")).otherwise(F.lit(0).cast("bigint"))
    tuples = F.transform(every, lambda t: F.struct(t["k"].alias("k"), t["v"].alias("v"), t["occ"].alias("occ"), reduce(lambda a, b: a.bitwiseOR(b), [bit(i, t) for i, _ in emits]).alias("mask")))
    return rows.select(F.explode(tuples).alias("t")).select("t.*")


# Shared output among jobs of several signatures.


def by_signature(jobs: list[JobSpec]) -> list[list[JobSpec]]:
    """Jobs that emit the same tuples, in the order of their first members."""
    found: dict[tuple, list[JobSpec]] = {}
    for j in jobs:
        found.setdefault(j.map.signature, []).append(j)
    return list(found.values())


def mask_signatures(df: DataFrame, jobs: list[JobSpec], predicates: dict[int, Column] | None = None) -> DataFrame:
    """Wrapper map of a mixed group: (sig, key slots, v, mask words), one row for each signature under which any job accepts the row.

    A tuple that several jobs of a signature accept travels once; bits count within the signature.
    """
    groups = by_signature(jobs)
    used = [k for k in SLOTS if any(j.map.key_type == k for j in jobs)]
    words = max(-(-len(g) // WORD_BITS) for g in groups)
    emits = []
    for number, group in enumerate(groups):
        masks = mask_words(group, predicates)
        masks += [F.lit(0).cast("bigint")] * (words - len(masks))
        own = [predicates[j.job_id] if predicates else j.predicate for j in group]
        tuple_ = F.struct(F.lit(number).alias("sig"), *_slots(group[0], used), F.expr(group[0].map.value).cast("bigint").alias("v"), *[m.alias(f"mask{i}") for i, m in enumerate(masks)])
        emits.append(F.when(_any(own), tuple_))
    kept = df if predicates else df.where(_any([j.filter for j in jobs]))
    return kept.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


def dispatch_signatures(masked: DataFrame, jobs: list[JobSpec]) -> DataFrame:
    """Wrapper reduce of a mixed group: one aggregate on signature and key feeds each job whose bit is set."""
    groups = by_signature(jobs)
    slots = [c for c in masked.columns if c.startswith("k_")]
    columns = []
    for i in range(max(map(len, groups))):
        hit = _has_bit(i)
        asked = {g[i].reduce.aggregate for g in groups if i < len(g)}
        columns += [F.count_if(hit).alias(f"m{i}"), F.count(F.when(hit, F.col("v"))).alias(f"n{i}")]
        columns += [_aggregate(a, F.when(hit, F.col("v"))).alias(f"{a}{i}") for a in sorted(asked)]
    emits = []
    for number, group in enumerate(groups):
        for i, j in enumerate(group):
            slot = SLOTS[j.map.key_type][0]
            agg = _finish(j.reduce.aggregate, F.col(f"{j.reduce.aggregate}{i}"), F.col(f"n{i}"))
            row = F.struct(F.lit(j.job_id).alias("job_id"), F.col(slot).cast("string").alias("key"), agg.alias("agg"))
            emits.append(F.when((F.col("sig") == number) & (F.col(f"m{i}") > 0), row))
    wide = masked.groupBy("sig", *slots).agg(*columns)
    return wide.select(F.explode(F.filter(F.array(*emits), lambda x: x.isNotNull())).alias("x")).select("x.*")


def share_hybrid(df: DataFrame, jobs: list[JobSpec], combine: bool = True, partitions: int | None = None) -> DataFrame:
    """One scan and one exchange for any group: common conjuncts first, then a tuple for each signature with a bit for each job."""
    common, rest = common_conjuncts(jobs)
    predicates = None
    if common:
        df = df.where(condition(common)).where(_any([condition(c) for c in rest.values()]))
        predicates = {i: conjunction(c) for i, c in rest.items()}
    masked = mask_signatures(df, jobs, predicates)
    if not combine:
        slots = [c for c in masked.columns if c.startswith("k_")]
        masked = masked.repartition(*([partitions] if partitions else []), "sig", *slots)
    return dispatch_signatures(masked, jobs)


# Choice of a plan for a group.


def strategy_for(jobs: list[JobSpec]) -> str:
    if len(jobs) == 1:
        return "single"
    levels = {sharing_level(a, b) for i, a in enumerate(jobs) for b in jobs[:i]}
    if levels == {"output"}:
        key = jobs[0].map.key
        if all(getattr(c, "column", None) == key for j in jobs for c in j.map.where):
            return "key_filters"
        return "output" if len(jobs) > WORD_BITS else "filtered_agg"
    if len({j.map.filters for j in jobs}) == 1:
        return "grouping_sets"
    if "output" in levels:
        return "hybrid"
    if common_conjuncts(jobs)[0]:
        return "parts"
    return "scan"


def build_group(df: DataFrame, jobs: list[JobSpec], strategy: str = "auto", combine: bool = True) -> DataFrame:
    """One plan for a group of jobs."""
    if len(jobs) > MAX_GROUP:
        return reduce(DataFrame.unionByName, [build_group(df, jobs[i : i + MAX_GROUP], strategy, combine) for i in range(0, len(jobs), MAX_GROUP)])
    chosen = strategy_for(jobs) if strategy == "auto" else strategy
    if not combine and chosen in ("filtered_agg", "key_filters"):
        chosen = "output"
    plans = {
        "single": lambda: run_one(df, jobs[0], combine),
        "scan": lambda: share_scan(df, jobs, combine),
        "output": lambda: share_output(df, jobs, combine),
        "filtered_agg": lambda: share_filtered_agg(df, jobs),
        "key_filters": lambda: share_key_filters(df, jobs),
        "grouping_sets": lambda: share_grouping_sets(df, jobs),
        "hybrid": lambda: share_hybrid(df, jobs, combine),
        "parts": lambda: share_map_parts(df, jobs),
    }
    return plans[chosen]()
