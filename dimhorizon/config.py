"""What a user says of the data and of a run."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DateType, NumericType, TimestampNTZType, TimestampType

EPS = 1e-12
TASK_BYTES = 256 << 20
ALL_FILTERS = frozenset({"zero", "bound", "power"})


@dataclass(frozen=True)
class Dim:
    """One criterion: the column, whether small or large is better, and its bounds if known."""

    name: str
    prefer: str = "min"
    lo: float | None = None
    hi: float | None = None


@dataclass(frozen=True)
class UncertainSpec:
    """Discrete objects: rows (oid, iid, p, dims), one a possible instance."""

    oid: str
    iid: str
    p: str
    dims: tuple[Dim, ...]


@dataclass(frozen=True)
class RegionSpec:
    """Continuous objects: rows (oid, lower and upper bounds by dimension) with a density of product form."""

    oid: str
    lo: tuple[str, ...]
    hi: tuple[str, ...]
    pdf: str = "uniform"


@dataclass(frozen=True)
class SkylineConfig:
    threshold: float = 0.3
    sample_size: int = 200
    sample_most: int = 5000
    sample_instances: int = 1_000_000
    split_threshold: int | None = None
    top_k: int = 50
    mem_bytes: int | None = None
    obj_bytes: int = 1024
    alpha: float = 0.8
    delta: float = 0.01
    machines: int = 8
    slots: int | None = None  # tasks that run at once in the map side and the kernel, if there are to be fewer
    filters: frozenset = ALL_FILTERS
    group: bool = True
    balance: bool = True
    max_depth: int = 12
    max_leaves: int = 1024
    points: int = 16
    rule: str = "lowdisc"
    own_share: str = "member_only"
    engine: str = "kernel"
    early_stop: bool = True
    envelope: bool = True
    corners: int = 4096  # strongest whole objects looked at for corners beyond which points are zero and stay away from the exchange; 0: none
    chunk: int | None = 128
    seed: int = 0

    def memory(self, objects: int) -> int:
        """Bytes of a group: what a task has at most, less where that already makes about two groups a machine."""
        return min(self.task_bytes, max(1, int(objects * self.obj_bytes / (2 * self.machines * self.alpha)) + 1))

    @property
    def task_bytes(self) -> int:
        """Bytes that a task may hold of candidates: as told, else TASK_BYTES."""
        return self.mem_bytes or TASK_BYTES

    def sample_of(self, objects: int, rule: int) -> int:
        """Objects to draw: sample_size; where memory binds, what the rule asks for, up to sample_most (groups that still turn out too large are split at run time)."""
        binds = self.task_bytes < objects * self.obj_bytes / (2 * self.machines * self.alpha)
        return max(self.sample_size, min(rule, self.sample_most)) if binds else self.sample_size


def _number(df: DataFrame, name: str) -> Column:
    kind = df.schema[name].dataType
    if isinstance(kind, (DateType,)):
        return F.unix_date(name).cast("double")
    if isinstance(kind, (TimestampType, TimestampNTZType)):
        return F.col(name).cast("timestamp").cast("double")
    if isinstance(kind, NumericType):
        return F.col(name).cast("double")
    raise TypeError(f"{name}: {kind.simpleString()} is no coordinate")


def bind(df: DataFrame, spec: UncertainSpec, check: bool = True) -> DataFrame:
    """(oid, iid, p, x0, ...): doubles, small is better; refuses nulls, NaN and masses over 1."""
    for name in (spec.oid, spec.iid, spec.p, *(d.name for d in spec.dims)):
        if name not in df.columns:
            raise ValueError(f"no column {name}")
    tops = {}
    free = [d.name for d in spec.dims if d.prefer == "max" and d.hi is None]
    if free:
        row = df.agg(*(F.max(_number(df, c)).alias(c) for c in free)).first()
        tops = row.asDict()
    xs = [((d.hi if d.hi is not None else tops[d.name]) - _number(df, d.name) if d.prefer == "max" else _number(df, d.name) - (d.lo or 0.0)).alias(f"x{k}") for k, d in enumerate(spec.dims)]
    flat = df.select(F.col(spec.oid).cast("long").alias("oid"), F.col(spec.iid).cast("long").alias("iid"), F.col(spec.p).cast("double").alias("p"), *xs)
    if check:
        refuse(flat)
    return flat


def refuse(flat: DataFrame) -> None:
    """One pass over the instances: raises where they are no uncertain objects."""
    xs = dims_of(flat)
    wrong = F.lit(False)
    for c in ("oid", "iid", "p", *xs):
        wrong = wrong | F.col(c).isNull()
    for c in ("p", *xs):
        wrong = wrong | F.isnan(c)
    bad = flat.groupBy("oid").agg(F.count_if(wrong).alias("missing"), F.count_if((F.col("p") <= 0) | (F.col("p") > 1)).alias("outside"), F.sum("p").alias("mass")).agg(F.sum("missing"), F.sum("outside"), F.max("mass")).first()
    if bad[0]:
        raise ValueError(f"{bad[0]} instances hold null or NaN")
    if bad[1]:
        raise ValueError(f"{bad[1]} instances have a probability outside (0, 1]")
    if bad[2] is not None and bad[2] > 1 + EPS:
        raise ValueError(f"an object's probabilities add up to {bad[2]}")


def bind_regions(df: DataFrame, spec: RegionSpec, check: bool = True) -> DataFrame:
    """(oid, lo array, hi array, kind)."""
    out = df.select(F.col(spec.oid).cast("long").alias("oid"), F.array(*(F.col(c).cast("double") for c in spec.lo)).alias("lo"), F.array(*(F.col(c).cast("double") for c in spec.hi)).alias("hi"), F.lit(spec.pdf).alias("kind"))
    if check and not out.where(F.exists(F.zip_with("lo", "hi", lambda a, b: a.isNull() | b.isNull() | F.isnan(a) | F.isnan(b) | (a >= b)), lambda x: x)).isEmpty():
        raise ValueError("a region has a bound missing or no extent")
    return out


def dims_of(flat: DataFrame) -> list[str]:
    return sorted((c for c in flat.columns if c[0] == "x" and c[1:].isdigit()), key=lambda c: int(c[1:]))


def nest(flat: DataFrame, *more: Column) -> DataFrame:
    """(oid, iid array, p array, x array): one row an object, instances in order, coordinates one after the other; more: aggregates of the object beside them."""
    x = F.array(*dims_of(flat))
    inst = F.array_sort(F.collect_list(F.struct("iid", "p", x.alias("x"))))
    rows = flat.groupBy("oid").agg(inst.alias("i"), *more)
    return rows.select("oid", F.col("i.iid").alias("iid"), F.col("i.p").alias("p"), F.flatten("i.x").alias("x"), *rows.columns[2:])


def unnest(nested: DataFrame, d: int) -> DataFrame:
    """nest() undone."""
    rows = nested.select("oid", F.posexplode(F.arrays_zip("iid", "p")).alias("at", "i"), "x")
    return rows.select("oid", "i.iid", "i.p", *(F.get("x", F.col("at") * d + k).alias(f"x{k}") for k in range(d)))
