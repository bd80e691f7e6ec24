"""Working columns: _t0.. (doubles, smaller is better), _o0.. (ordinals), _score, and the input row as _row."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from partialsky.domains.order import MAX_NODES, PoDomain
from partialsky.functions.columns import MASK_BITS
from partialsky.spec import SkylineSpec

EXACT = 1 << 53  # integers up to here are doubles
INLINE = 64  # domains up to this size become a literal map; larger ones a broadcast join of at most MAX_NODES rows


def as_double(df: DataFrame, name: str) -> Column:
    """An orderable column as a double.

    Integers beyond 2**53, and decimals that no double equals, are refused: rounded, different values would tie.
    """
    kind = df.schema[name].dataType
    c = F.col(f"`{name}`")
    if isinstance(kind, T.DateType):
        return F.unix_date(c).cast("double")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(c).cast("double")
    if isinstance(kind, T.TimestampNTZType):  # without a zone, so that no hour comes twice
        second = F.date_part(F.lit("SECOND"), c).cast("double")
        return F.unix_date(c.cast("date")).cast("double") * 86400e6 + F.hour(c) * 3600e6 + F.minute(c) * 60e6 + second * 1e6
    lost = F.raise_error(F.lit(f"{name}: a value that no double holds exactly")).cast(kind)
    if isinstance(kind, T.LongType):
        return F.when((c > EXACT) | (c < -EXACT), lost).otherwise(c).cast("double")
    if isinstance(kind, T.DecimalType):
        return F.when(c.cast("double").cast(kind) != c, lost).otherwise(c).cast("double")
    if isinstance(kind, (T.NumericType, T.BooleanType)):
        return c.cast("double")
    raise TypeError(f"{name}: {kind.simpleString()} has no order as a number")


def domain_key(df: DataFrame, name: str) -> Column:
    """Sets are compared without order and repetition."""
    c = F.col(f"`{name}`")
    return F.array_sort(F.array_distinct(c)) if isinstance(df.schema[name].dataType, T.ArrayType) else c


def ranked(df: DataFrame, attr, table, place: int, nulls: str) -> DataFrame:
    """Adds _o<place>: the ordinal of the value; 0 for an unknown one, n + 1 for null where nulls count as worst."""
    key, kind = domain_key(df, attr.name), df.schema[attr.name].dataType
    pairs = [(v, table.ordinals[n]) for v, n in attr.domain.node_of.items()]
    atomic = not isinstance(kind, (T.ArrayType, T.StructType))
    if atomic and len(pairs) <= INLINE:
        found = F.create_map(*(x for v, o in pairs for x in (F.lit(v).cast(kind), F.lit(o))))[key] if pairs else F.lit(None).cast("int")
        out = df.withColumn(f"_o{place}", found)
    else:
        rows = [(list(v) if isinstance(kind, T.ArrayType) else v, o) for v, o in pairs]
        known = df.sparkSession.createDataFrame(rows, T.StructType([T.StructField("_value", kind), T.StructField(f"_o{place}", T.IntegerType())]))
        out = df.join(F.broadcast(known), key == F.col("_value"), "left").drop("_value")
    o = F.col(f"_o{place}")
    missing = F.col(f"`{attr.name}`").isNull()
    return out.withColumn(f"_o{place}", F.when(missing, F.lit(table.n + 1) if nulls == "worst" else F.lit(None)).otherwise(F.coalesce(o, F.lit(0))).cast("int"))


def completed(df: DataFrame, spec: SkylineSpec) -> SkylineSpec:
    """With unknown='isolated', values that a domain lacks join it, related to nothing."""
    if spec.unknown != "isolated":
        return spec
    domains: dict[str, PoDomain] = {}
    for a in spec.po_attrs:
        known = a.domain
        found = [r[0] for r in df.where(F.col(f"`{a.name}`").isNotNull()).select(domain_key(df, a.name)).distinct().limit(MAX_NODES + 1).collect()]
        found = [tuple(v) if isinstance(v, (list, tuple)) else v for v in found]
        new = sorted((v for v in found if v not in known.node_of), key=repr)
        if new:
            groups: dict[int, list] = {}
            for v, n in known.node_of.items():
                groups.setdefault(n, []).append(v)
            domains[a.name] = PoDomain.from_edges([*known.values, *new], [(known.name_of[x], known.name_of[y]) for x, y in known.edges], groups.values())
    return spec.with_domains(domains) if domains else spec


def encode(df: DataFrame, spec: SkylineSpec, masks: bool = False) -> DataFrame:
    """(_row, working columns); with masks also _m (bit mask) or _p, _i (number, intervals) for plans without Python."""
    out = df.withColumn("_row", F.struct(*(F.col(f"`{c}`") for c in df.columns)))
    for j, a in enumerate(spec.to_attrs):
        c = as_double(df, a.name)
        c = F.when(F.isnan(c), F.lit(None)).otherwise(c if a.direction == "min" else -c)
        out = out.withColumn(f"_t{j}", c + F.lit(0.0))
    for j, (a, table) in enumerate(zip(spec.po_attrs, spec.labels)):
        out = ranked(out, a, table, j, spec.nulls)
        if spec.unknown == "error":
            out = out.withColumn(f"_o{j}", F.when(F.col(f"_o{j}") == 0, F.raise_error(F.lit(f"{a.name}: a value outside its domain"))).otherwise(F.col(f"_o{j}")))
    work = [f"_t{j}" for j in range(spec.m)] + [f"_o{j}" for j in range(spec.k)]
    group = [F.col(f"`{g}`").alias(f"_g{i}") for i, g in enumerate(spec.group_by)]
    out = out.select("_row", *group, *work)
    for c in work:
        if spec.nulls == "error":
            out = out.withColumn(c, F.when(F.col(c).isNull(), F.raise_error(F.lit(f"{c}: a null among the skyline attributes"))).otherwise(F.col(c)))
        elif spec.nulls == "worst" and c.startswith("_t"):
            out = out.withColumn(c, F.coalesce(c, F.lit(float("inf"))))
    if spec.nulls == "exclude":
        for c in work:
            out = out.where(F.col(c).isNotNull())
    out = out.withColumn("_score", score(out, spec))
    return with_masks(out, spec) if masks else out


def score(out: DataFrame, spec: SkylineSpec) -> Column:
    """A monotone score of the working columns; l2 and linf are taken from the least value of each attribute."""
    cols = [F.col(f"_t{j}") for j in range(spec.m)] + [F.col(f"_o{j}").cast("double") for j in range(spec.k)]
    if spec.norm != "l1":
        least = out.agg(*(F.min(f"_t{j}").alias(f"_t{j}") for j in range(spec.m))).first() if spec.m else ()
        cols = [c - F.lit(float(least[j] or 0)) if j < spec.m else c for j, c in enumerate(cols)]
    if spec.norm == "l2":
        cols = [c * c for c in cols]
    if spec.norm == "linf":
        return F.greatest(*cols) if len(cols) > 1 else cols[0]
    total = cols[0]
    for c in cols[1:]:
        total = total + c
    return total


def order_columns(spec: SkylineSpec) -> list[str]:
    """Score first; ties of rounded or weakly monotone scores by the coordinates, so that a dominator always comes first."""
    return ["_score", *(f"_t{j}" for j in range(spec.m)), *(f"_o{j}" for j in range(spec.k))]


def with_masks(out: DataFrame, spec: SkylineSpec) -> DataFrame:
    for j, table in enumerate(spec.labels):
        n = table.n
        if n + 2 <= MASK_BITS:
            reach = spec.reach[j]
            rows = [(o, int(sum(1 << y for y in range(n + 2) if reach[o, y])) | (1 << o if o else 1)) for o in range(n + 2)]
            out = out.withColumn(f"_m{j}", F.create_map(*(F.lit(x) if i % 2 == 0 else F.lit(x).cast("long") for r in rows for i, x in enumerate(r)))[F.col(f"_o{j}")])
        else:
            rows = [(int(o), int(table.tree[v][1]), [tuple(i) for i in table.intervals[v]]) for v, o in enumerate(table.ordinals)] + [(n + 1, n + 1, [(n + 1, n + 1)])]
            rows = [(o, p, i + ([(n + 1, n + 1)] if o <= n else [])) for o, p, i in rows]  # every value beats null, whose number is n + 1
            known = out.sparkSession.createDataFrame(rows, f"_k int, _p{j} int, _i{j} array<struct<lo:int,hi:int>>")
            out = out.join(F.broadcast(known), F.col(f"_o{j}") == F.col("_k"), "left").drop("_k")
    return out


def masks_of(spec: SkylineSpec) -> list[bool]:
    return [t.n + 2 <= MASK_BITS for t in spec.labels]

