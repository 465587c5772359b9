"""Shared selection: rows met with a table of constants in place of one filter per query, and their routing."""

from __future__ import annotations

import bisect
import math
from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

NESTED, RANK, HASH, AUTO = "nested", "rank", "hash", "auto"
#: The number of constants a row meets; sources can't have columns of these names.
RANKED, TAG = "_rank", "const_id"
#: Constants that a plan holds as literals, and those that are sent to every task without Spark's own check of their size: at 40 bytes each some 40 MB.
LITERALS, MOST_SENT = 1000, 1_000_000


@dataclass(frozen=True)
class Constants:
    """Distinct constants of one selection signature, as (id, value) pairs: `attr op value`. Driver-sized by nature."""

    attr: str
    op: str
    rows: tuple[tuple[int, object], ...]

    @staticmethod
    def of(attr: str, op: str, values) -> "Constants":
        return Constants(attr, op, tuple(enumerate(values)))

    def __len__(self) -> int:
        return len(self.rows)

    def frame(self, spark: SparkSession, kind: str) -> DataFrame:
        return spark.createDataFrame([(i, v) for i, v in self.rows], f"const_id int, const_val {kind}")

    def typed(self, spark: SparkSession, kind: T.DataType) -> tuple["Constants", str]:
        """The same predicates with constants that compare exactly with an attribute of that type, and the constants' type.

        Against whole numbers a fraction moves to the whole number with the same answers (`x > 100.5` is `x > 100`,
        `x < 100.5` is `x < 101`), and an equality with one goes, as nothing meets it. Other constants are cast as
        Spark casts them, decimals to as many places as they have. Constants that Spark can't cast raise.
        """
        if isinstance(kind, T.IntegralType) and all(isinstance(v, (int, float, Decimal)) and not isinstance(v, bool) for _, v in self.rows):
            whole = []
            for i, v in self.rows:
                if v != v or v in (math.inf, -math.inf):
                    raise ValueError(f"{self.attr} {self.op} {v}: whole numbers don't compare with that")
                if v != int(v) and self.op == "=":
                    continue
                n = math.floor(v) if self.op in (">", "<=", "=") else math.ceil(v)
                if not -(1 << 63) <= n < 1 << 63:
                    raise ValueError(f"{self.attr} {self.op} {v}: beyond the range of whole numbers")
                whole.append((i, n))
            return Constants(self.attr, self.op, tuple(whole)), "bigint"
        if isinstance(kind, T.DecimalType):
            exact = [(i, v if isinstance(v, Decimal) else Decimal(str(v))) for i, v in self.rows]
            scale = max([kind.scale, *(-v.as_tuple().exponent for _, v in exact)])
            return Constants(self.attr, self.op, tuple(exact)), f"decimal(38,{min(scale, 18)})"
        if isinstance(kind, (T.FloatType, T.DoubleType)) and all(isinstance(v, (int, float, Decimal)) for _, v in self.rows):
            # A float attribute compares as a double: only so has 0.1 one meaning for all constants.
            return Constants(self.attr, self.op, tuple((i, float(v)) for i, v in self.rows)), "double"
        if isinstance(kind, T.StringType) and all(isinstance(v, str) for _, v in self.rows):
            return self, "string"
        name = kind.simpleString()
        return Constants(self.attr, self.op, tuple(zip([i for i, _ in self.rows], _cast(spark, [v for _, v in self.rows], name), strict=True))), name

    def only(self, ids) -> "Constants":
        wanted = set(ids)
        return Constants(self.attr, self.op, tuple(r for r in self.rows if r[0] in wanted))

    def weakest_first(self) -> list[tuple[int, object]]:
        """The order in which a row that meets a constant has met all before it."""
        return sorted(self.rows, key=lambda r: (r[1] != r[1], 0 if r[1] != r[1] else r[1], r[0]), reverse=self.op in ("<", "<="))  # NaN is the largest


def holds(attr: Column, op: str, value) -> Column:
    return {">": attr > value, "<": attr < value, ">=": attr >= value, "<=": attr <= value, "=": attr == value}[op]


def _cast(spark: SparkSession, values: list, kind: str) -> list:
    """Values as Spark casts them to kind, in one row of the driver's own."""
    if not values:
        return []
    names = {int: "long", float: "double", str: "string"}
    own = {type(v) for v in values}
    if len(own) == 1 and next(iter(own)) in names:
        return [r[0] for r in spark.createDataFrame([(v,) for v in values], f"v {names[next(iter(own))]}").select(F.col("v").cast(kind)).collect()]  # as many as constants
    return list(spark.range(1).select(F.array(*[F.lit(v).cast(kind) for v in values])).first()[0])


def _quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def literal_sql(value: object, kind: str) -> str | None:
    """A constant of a type as SQL text, None if the type has no text of its own. One text makes a plan much faster than as many Column objects."""
    if kind == "bigint" or kind == "double" or kind.startswith("decimal"):
        return f"cast('{value!s}' as {kind})"
    if kind == "string":
        return "'" + str(value).replace("\\", "\\\\").replace("'", "\\'") + "'"
    return f"date'{value}'" if kind == "date" else None


def checked_names(df: DataFrame) -> None:
    taken = {TAG, RANKED} & set(df.columns)
    if taken:
        raise ValueError(f"a matched relation can't have columns {sorted(taken)}: results carry them")


def match_constants(df: DataFrame, c: Constants, method: str = AUTO) -> DataFrame:
    """df with const_id, a row for each constant met. Nulls meet none.

    nested: broadcast join on the comparison; hash: equi join; rank: one search per row among the sorted constants,
    then its prefix. Constants are driver records; beyond MOST_SENT of them Spark decides by their size whether an
    equi join broadcasts them, and nested loops are refused.
    """
    if method == AUTO:
        method = HASH if c.op == "=" else RANK
    checked_names(df)
    if not len(c):
        return df.withColumn(TAG, F.lit(None).cast("int")).limit(0)
    if method == RANK:
        if c.op == "=":
            raise ValueError("ranks need an order of predicates; equal ones have none")
        return expand_ranks(rank_constants(df, c), c)
    if method == NESTED and len(c) > MOST_SENT:
        raise ValueError(f"{len(c)} constants are too many for nested loops; use ranks")
    exact, kind = c.typed(df.sparkSession, df.schema[c.attr].dataType)
    side = exact.frame(df.sparkSession, kind)
    return df.join(F.broadcast(side) if len(c) <= MOST_SENT else side, holds(F.col(c.attr), c.op, F.col("const_val"))).drop("const_val")


def rank_constants(df: DataFrame, c: Constants, *, literal_limit: int = LITERALS) -> DataFrame:
    """df with `_rank`, the number of constants that a row meets; rows that meet none are gone. No row is doubled.

    Up to literal_limit constants, and for types that search_key does not know, the rank is a binary search written
    as a column expression; beyond it, an Arrow function searches a sorted array. Both compare in the same type.
    """
    checked_names(df.drop(TAG))
    attr = F.col(c.attr)
    rank, weakest = _rank(df, c, literal_limit)
    if weakest is not None:
        return df.where(attr.isNotNull() & weakest).withColumn(RANKED, rank)
    return df.where(attr.isNotNull()).withColumn(RANKED, rank).where(f"{RANKED} > 0")


def place_constants(df: DataFrame, c: Constants, *, literal_limit: int = LITERALS) -> DataFrame:
    """df with `_rank` and all of its rows: how many constants of a range are met, or which of an equality's in weakest_first order, from 1; 0 if none is."""
    checked_names(df)
    attr = F.col(c.attr)
    exact, kind = c.typed(df.sparkSession, df.schema[c.attr].dataType)
    if not len(exact):
        return df.withColumn(RANKED, F.lit(0))
    if c.op == "=":
        # Numbered before they are typed, as equalities that nothing meets are gone then.
        places = {i: k for k, (i, _) in enumerate(c.weakest_first(), 1)}
        side = Constants(c.attr, c.op, tuple((places[i], v) for i, v in exact.rows)).frame(df.sparkSession, kind)
        placed = df.join(F.broadcast(side) if len(c) <= MOST_SENT else side, attr == F.col("const_val"), "left")
        return placed.withColumn(RANKED, F.coalesce(TAG, F.lit(0))).drop(TAG, "const_val")
    rank, weakest = _rank(df, c, literal_limit)
    return df.withColumn(RANKED, F.when(attr.isNotNull() if weakest is None else weakest, rank).otherwise(0))


def _rank(df: DataFrame, c: Constants, literal_limit: int) -> tuple[Column, Column | None]:
    """The rank of rows that aren't null, and the condition that they have to meet first, if any."""
    exact, name = c.typed(df.sparkSession, df.schema[c.attr].dataType)
    ordered = [v for _, v in exact.weakest_first()]
    attr, kind = F.col(c.attr), T.DoubleType() if name == "double" else df.schema[c.attr].dataType
    if len(ordered) <= literal_limit or search_key(attr, kind) is None:
        texts = [literal_sql(v, name) for v in ordered]
        value = lambda k: F.lit(ordered[k]).cast(name)

        def search(low: int, high: int) -> Column:
            """The rank, known to be low to high."""
            if low == high:
                return F.lit(low)
            mid = (low + high + 1) // 2
            return F.when(holds(attr, c.op, value(mid - 1)), search(mid, high)).otherwise(search(low, mid - 1))

        def search_sql(low: int, high: int) -> str:
            if low == high:
                return str(low)
            mid = (low + high + 1) // 2
            return f"case when {_quoted(c.attr)} {c.op} {texts[mid - 1]} then {search_sql(mid, high)} else {search_sql(low, mid - 1)} end"

        return F.expr(search_sql(1, len(ordered))) if None not in texts else search(1, len(ordered)), holds(attr, c.op, value(0))
    from ..functions.udfs import rank_function

    keys = _keys(df.sparkSession, ordered, name, kind)
    return rank_function(keys, c.op)(F.coalesce(search_key(attr, kind), F.lit(keys[0]))), None  # the function may see rows that a condition leaves out


def search_key(col: Column, kind: T.DataType) -> Column | None:
    """A column of kind as numbers or strings that an array holds exactly and in Spark's order; None if there are none."""
    if isinstance(kind, T.IntegralType):
        return col.cast("long")
    if isinstance(kind, (T.FloatType, T.DoubleType)):
        return col.cast("double")
    if isinstance(kind, T.DateType):
        return F.unix_date(col).cast("long")
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col)
    return col if kind == T.StringType() else None


def _keys(spark: SparkSession, values: list, name: str, kind: T.DataType) -> list:
    """Search keys of constants of the type named."""
    if name in ("bigint", "double", "string"):
        return values
    rows = spark.createDataFrame([(v,) for v in values], f"v {name}").select(search_key(F.col("v"), kind))
    return [r[0] for r in rows.collect()]  # as many as constants


def expand_ranks(ranked: DataFrame, c: Constants, *, literal_limit: int = LITERALS) -> DataFrame:
    """A row for each constant of a row's prefix. Beyond literal_limit constants, places in the prefix are joined with a table of ids."""
    ids = [i for i, _ in c.weakest_first()]
    if len(ids) <= literal_limit:
        return ranked.withColumn(TAG, F.explode(F.slice(F.expr(f"array({', '.join(f'int({i})' for i in ids)})"), F.lit(1), F.col(RANKED)))).drop(RANKED)
    places = ranked.withColumn(RANKED, F.explode(F.sequence(F.lit(1), F.col(RANKED))))
    if ids == sorted(ids) and ids[-1] - ids[0] == len(ids) - 1:
        return places.withColumn(TAG, (F.col(RANKED) + F.lit(ids[0] - 1)).cast("int")).drop(RANKED)
    named = ranked.sparkSession.createDataFrame([(k + 1, i) for k, i in enumerate(ids)], f"_place int, {TAG} int")
    return places.join(F.broadcast(named) if len(ids) <= MOST_SENT else named, F.col(RANKED) == F.col("_place")).drop(RANKED, "_place")


def match_between(df: DataFrame, attr: str, ranges: list[tuple[int, int, int]], *, width: int) -> DataFrame:
    """Two-sided predicates low <= attr <= high as (id, low, high): met by bins of width, then checked exactly."""
    checked_names(df)
    side = df.sparkSession.createDataFrame(ranges, f"{TAG} int, _low long, _high long")
    bins = side.withColumn("_of_bin", F.explode(F.expr(f"sequence(floor(_low / {width}), floor(_high / {width}))")))
    met = (F.floor(F.col(attr) / width) == F.col("_of_bin")) & F.col(attr).between(F.col("_low"), F.col("_high"))
    return df.join(F.broadcast(bins) if len(ranges) <= MOST_SENT else bins, met).drop("_of_bin", "_low", "_high")


def guard(c: Constants, kind: T.DataType | None = None) -> Column:
    """The union of all predicates: the weakest one of a range signature, membership of an equality signature.

    kind is the attribute's type, which constants are brought into as for matching; without it Spark compares them as literals.
    """
    attr, name = F.col(c.attr), None
    if kind is not None and len(c):
        c, name = c.typed(SparkSession.active(), kind)
    value = lambda v: F.lit(v) if name is None else F.lit(v).cast(name)
    if not len(c):
        return F.lit(False)
    if c.op == "=":
        texts = [literal_sql(v, name or "") for _, v in c.rows]
        return F.expr(f"{_quoted(c.attr)} in ({', '.join(texts)})") if None not in texts else attr.isin([value(v) for _, v in c.rows])
    return holds(attr, c.op, value(c.weakest_first()[0][1]))


def guarded(df: DataFrame, c: Constants, how: str = "auto") -> DataFrame:
    """df without rows that meet no constant. how: `minmax` (range), `isin`, `semi` (semi join) or `bloom` (equality)."""
    kind = df.schema[c.attr].dataType
    if how == "auto":
        how = "minmax" if c.op != "=" else "isin" if len(c) <= 200 else "semi"
    if how in ("minmax", "isin") or not len(c):
        return df.where(guard(c, kind))
    if how == "semi":
        return df.join(_members(df, c), F.col(c.attr) == F.col("const_val"), "left_semi")
    if how == "bloom":
        from ..functions.udfs import bloom_guard

        exact, name = c.typed(df.sparkSession, kind)
        return df.where(bloom_guard([v for _, v in exact.rows], F.col(c.attr).cast(name)))
    raise ValueError(f"no guard {how!r}")


def _members(df: DataFrame, c: Constants) -> DataFrame:
    exact, name = c.typed(df.sparkSession, df.schema[c.attr].dataType)
    side = exact.frame(df.sparkSession, name).select("const_val")
    return F.broadcast(side) if len(c) <= MOST_SENT else side


def outside_guard(df: DataFrame, c: Constants) -> DataFrame:
    """Rows that meet no constant, those with null in the attribute among them."""
    if c.op == "=":
        return df.join(_members(df, c), F.col(c.attr) == F.col("const_val"), "left_anti")
    return df.where(~F.coalesce(guard(c, df.schema[c.attr].dataType), F.lit(False)))


def widened(old: Constants, new: Constants, kind: T.DataType | None = None) -> Column:
    """Rows that the new constants' guard lets pass and the old one's did not."""
    return guard(new, kind) & ~F.coalesce(guard(old, kind), F.lit(False))


def split(tagged: DataFrame, path: str, *, buckets: int | None = None, salts: int = 16) -> None:
    """Lay a matched set out by destination: a folder per constant, or per bucket of constants where those are many.

    The weakest of nested predicates holds nearly all rows, so each destination is written by up to salts tasks.
    """
    key = TAG if buckets is None else "const_bucket"
    out = tagged if buckets is None else tagged.withColumn("const_bucket", F.pmod(TAG, F.lit(buckets)))
    plain = [F.col(f.name) for f in tagged.schema if not isinstance(f.dataType, (T.MapType, T.VariantType))]
    out.repartition(F.col(key), F.pmod(F.xxhash64(*plain), F.lit(salts))).write.mode("overwrite").partitionBy(key).parquet(path)


def split_rows_of(spark: SparkSession, path: str, const_ids: list[int], schema: T.StructType) -> DataFrame:
    """What split laid out for some constants: only their folders are read."""
    return spark.read.schema(schema).parquet(path).where(F.col(TAG).isin(const_ids))


def prefix_length(values: list, v, op: str) -> int:
    """How many of sorted values v meets; the plain counterpart of rank_constants."""
    n = len(values)
    return {">": bisect.bisect_left(values, v), ">=": bisect.bisect_right(values, v), "<": n - bisect.bisect_right(values, v), "<=": n - bisect.bisect_left(values, v)}[op]
