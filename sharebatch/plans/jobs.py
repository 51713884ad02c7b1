"""Group-by jobs: what a job reads, emits and aggregates, in terms that Catalyst can plan.

Predicates, keys and values are SQL expressions over the columns of the common input, so a job is at once a Spark plan
and (``to_sql``) a plain query for another engine.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace

from pyspark.sql import Column
from pyspark.sql import functions as F

AGGREGATES = ("sum", "avg", "count", "min", "max")


@dataclass(frozen=True)
class Matches:
    """``column`` holds a match of ``pattern`` (the subset common to Java and RE2)."""

    column: str
    pattern: str

    def spark(self) -> str:
        return f"{self.column} RLIKE '{self.pattern}'"

    def duck(self) -> str:
        return f"regexp_matches({self.column}, '{self.pattern}')"

    @property
    def canonical(self) -> str:
        return f"{self.column}~{self.pattern}"


Conjunct = str | Matches


def canonical(conjunct: Conjunct) -> str:
    """One spelling for equal conjuncts: case and blanks do not count outside patterns."""
    return conjunct.canonical if isinstance(conjunct, Matches) else " ".join(conjunct.lower().split())


def _spark(conjunct: Conjunct) -> str:
    return conjunct.spark() if isinstance(conjunct, Matches) else conjunct


def _duck(conjunct: Conjunct) -> str:
    return conjunct.duck() if isinstance(conjunct, Matches) else conjunct


def condition(conjuncts: tuple[Conjunct, ...]) -> Column:
    """For a filter, which drops NULL by itself; in this plain form it can reach the scan."""
    return F.expr(" AND ".join(f"({_spark(c)})" for c in conjuncts)) if conjuncts else F.lit(True)


def conjunction(conjuncts: tuple[Conjunct, ...]) -> Column:
    """For a value: NULL counts as false, a tuple is emitted or it is not."""
    return F.coalesce(condition(conjuncts), F.lit(False)) if conjuncts else F.lit(True)


@dataclass(frozen=True)
class MapSpec:
    key: str
    value: str = "1"
    where: tuple[Conjunct, ...] = ()
    key_type: str = "string"  # int | string | double
    emit: Callable | None = None  # a black box: row dict -> iterable of (key, value)

    @property
    def filters(self) -> frozenset[str]:
        return frozenset(canonical(c) for c in self.where)

    @property
    def signature(self) -> tuple[str, str, str]:
        """Jobs with equal signatures emit tuples that may be shared."""
        return canonical(self.key), canonical(self.value), self.key_type


@dataclass(frozen=True)
class ReduceSpec:
    aggregate: str = "count"
    algebraic: bool = True  # a combiner is allowed
    reduce: Callable | None = None  # a black box: (key, iterator of values) -> value

    def __post_init__(self):
        if self.reduce is None and self.aggregate not in AGGREGATES:
            raise ValueError(f"unknown aggregate {self.aggregate}")


@dataclass(frozen=True)
class JobSpec:
    job_id: int
    label: str
    map: MapSpec
    reduce: ReduceSpec
    source: str = "input"

    @property
    def predicate(self) -> Column:
        return conjunction(self.map.where)

    @property
    def filter(self) -> Column:
        return condition(self.map.where)

    def to_sql(self, relation: str) -> str:
        """The job alone, in SQL for the oracle: job_id, key as text, agg as double."""
        v = self.map.value
        agg = {
            "sum": f"CAST(CAST(sum({v}) AS BIGINT) AS DOUBLE)",
            "avg": f"CAST(CAST(sum({v}) AS BIGINT) AS DOUBLE) / count({v})",
            "count": f"CAST(count({v}) AS DOUBLE)",
            "min": f"CAST(min({v}) AS DOUBLE)",
            "max": f"CAST(max({v}) AS DOUBLE)",
        }[self.reduce.aggregate]
        where = " AND ".join(f"({_duck(c)})" for c in self.map.where) or "TRUE"
        return (
            f"SELECT {self.job_id} AS job_id, CAST({self.map.key} AS VARCHAR) AS key, {agg} AS agg "
            f"FROM {relation} WHERE {where} GROUP BY {self.map.key}"
        )


@dataclass(frozen=True)
class JobBatch:
    """Jobs over one input, in order."""

    jobs: tuple[JobSpec, ...]
    source: str = "input"
    window: tuple[str, str] | None = None
    columns: tuple[str, ...] = field(default=())

    @staticmethod
    def of(jobs: list[JobSpec], columns: tuple[str, ...] = ()) -> JobBatch:
        if len({j.job_id for j in jobs}) != len(jobs):
            raise ValueError("job ids repeat")
        sources = {j.source for j in jobs}
        if len(sources) > 1:
            raise ValueError("jobs of one batch read one input")
        return JobBatch(tuple(jobs), next(iter(sources), "input"), None, columns)

    def __len__(self) -> int:
        return len(self.jobs)

    def __iter__(self):
        return iter(self.jobs)

    def to_sql(self, relation: str) -> str:
        return " UNION ALL ".join(f"({j.to_sql(relation)})" for j in self.jobs)

    def subset(self, ids: list[int]) -> JobBatch:
        by_id = {j.job_id: j for j in self.jobs}
        return replace(self, jobs=tuple(by_id[i] for i in ids))


def partition_by_input(jobs: list[JobSpec]) -> dict[str, JobBatch]:
    """One batch per input."""
    by_source: dict[str, list[JobSpec]] = {}
    for job in jobs:
        by_source.setdefault(job.source, []).append(job)
    return {s: JobBatch.of(js) for s, js in by_source.items()}


def sharing_level(a: JobSpec, b: JobSpec) -> str:
    """What two jobs can share: none, scan, map, part, output (a stronger level holds the weaker ones).

    ``output``: equal keys and values, so a tuple both accept can travel once.  ``map``: equal filters with
    different emissions.  ``part``: some common conjuncts.  Black boxes share the scan alone.
    """
    if a.source != b.source:
        return "none"
    if a.map.emit or b.map.emit:
        return "scan"
    if a.map.signature == b.map.signature:
        return "output"
    if a.map.filters == b.map.filters and a.map.filters:
        return "map"
    if a.map.filters & b.map.filters:
        return "part"
    return "scan"


def common_conjuncts(jobs: tuple[JobSpec, ...] | list[JobSpec]) -> tuple[tuple[Conjunct, ...], dict[int, tuple[Conjunct, ...]]]:
    """Conjuncts that all jobs have, and what remains of each job; cheap comparisons before patterns."""
    shared = frozenset.intersection(*[j.map.filters for j in jobs]) if jobs else frozenset()
    cost = lambda c: isinstance(c, Matches)
    first = sorted((c for c in jobs[0].map.where if canonical(c) in shared), key=cost) if jobs else []
    rest = {j.job_id: tuple(sorted((c for c in j.map.where if canonical(c) not in shared), key=cost)) for j in jobs}
    return tuple(first), rest
