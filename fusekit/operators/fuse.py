"""The fusion operator: exactly one row for each object, every other column resolved by its own function."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from fusekit.operators.resolve import SOURCE, SOURCE_ORD, SUBSUMED, TUPLE, Coalesce, Resolver, resolver

OBJECT_ID = "object_id"
BOOKKEEPING = (SOURCE, SOURCE_ORD, TUPLE, SUBSUMED, OBJECT_ID)


def data_columns(df: DataFrame, but: tuple[str, ...] | list[str] = ()) -> list[str]:
    return [c for c in df.columns if c not in BOOKKEEPING and c not in but]


def own_nulls(df: DataFrame, by: list[str]) -> tuple[DataFrame, list[str]]:
    """Grouping columns under which rows with a null key stay objects of their own."""
    hole = F.lit(False)
    for k in by:
        hole = hole | F.col(k).isNull()
    return df.withColumn("_alone", F.when(hole, F.col(TUPLE))), [*by, "_alone"]


def mark(column: str) -> Column:
    """Kind of the values of one object: empty, single, agree, uncertain or contradiction."""
    given, kinds, holes = F.count(column), F.count_distinct(column), F.count_if(F.col(column).isNull())
    return F.when(kinds == 0, "empty").when(kinds > 1, "contradiction").when(holes > 0, "uncertain").when(given == 1, "single").otherwise("agree")


def alternatives(column: str, limit: int | None = None) -> Column:
    """The original values with their sources, in order."""
    rows = F.array_sort(F.collect_list(F.struct(F.col(SOURCE_ORD).alias("source_ord"), F.col(TUPLE).alias("tuple_id"), F.col(SOURCE).alias("source"), F.col(column).alias("value"))))
    return F.slice(rows, 1, limit) if limit else rows


def fuse(
    df: DataFrame,
    by: str | list[str],
    resolve: dict[str, Resolver] | None = None,
    default: Resolver | None = None,
    columns: list[str] | None = None,
    annotate: bool = False,
    subsumption: bool = False,
    null_keys: str = "alone",
    order: Column | None = None,
    salts: int = 0,
) -> DataFrame:
    """Group by the key and resolve: one partial and one final aggregate over one shuffle by the key.

    ``resolve`` may give several functions for one column as ``{"out": ("column", resolver)}``. Columns
    without a function get ``default`` (COALESCE in table order). With ``annotate`` each resolved column
    c is followed by ``c_kind`` and ``c_lineage``. With ``salts``, votes about texts (ties: lowest) are counted
    in that many parts of each object, for objects of any size. ``subsumption``: rows that another row of the object
    says more than are left out by the functions that they would bias.
    """
    by = [by] if isinstance(by, str) else list(by)
    default = default or Coalesce()
    if subsumption and SUBSUMED not in df.columns:
        df = flag_subsumed(df, by)
    wanted: dict[str, tuple[str, Resolver]] = {}
    for out, how in (resolve or {}).items():
        wanted[out] = how if isinstance(how, tuple) else (out, how)
    for c in columns if columns is not None else data_columns(df, by):
        wanted.setdefault(c, (c, default))
    order = F.struct(SOURCE_ORD, TUPLE) if order is None else order
    outputs = []
    for out, (c, how) in wanted.items():
        outputs.append(how.over(c, order, subsumption).alias(out))
        if annotate:
            outputs += [mark(c).alias(f"{out}_kind"), alternatives(c).alias(f"{out}_lineage")]
    keys = by
    if null_keys == "alone" and by != [OBJECT_ID]:
        df, keys = own_nulls(df, by)
    votes = [out for out, (c, how) in wanted.items() if how.name == "vote_lowest" and isinstance(df.schema[c].dataType, T.StringType)] if salts and not annotate and not subsumption else []
    if votes:  # counted in two levels, so that no buffer holds an object's rows
        rest = [o for o, (out, _) in zip(outputs, wanted.items()) if out not in votes]
        counted = fuse_votes(df.select(*keys, *[F.col(wanted[v][0]).alias(v) for v in votes]), keys, votes, salts)
        if not rest:
            return counted.select(*by, *votes)
        held = df.groupBy(*keys).agg(*rest)
        on = F.lit(True)
        for k in keys:
            on = on & F.col(f"h.{k}").eqNullSafe(F.col(f"c.{k}"))
        joined = held.alias("h").join(counted.alias("c"), on)
        return joined.select(*[F.col(f"h.{k}") for k in by], *[F.col(f"c.{o}" if o in votes else f"h.{o}") for o in wanted])
    outputs = outputs or [F.count("*").alias("n_rows")]
    return df.groupBy(*keys).agg(*outputs).drop("_alone")


def fuse_votes(df: DataFrame, by: str | list[str], columns: list[str], salts: int = 16) -> DataFrame:
    """VOTE (ties: lowest value) for objects of any size: counts of each value first, salted, so that no
    task holds an object's rows; then the best value of each."""
    by = [by] if isinstance(by, str) else list(by)
    long = df.select(*by, F.explode(F.array(*[F.struct(F.lit(c).alias("c"), F.col(c).cast("string").alias("v")) for c in columns])).alias("x")).select(*by, "x.c", "x.v")
    salted = long.withColumn("s", F.pmod(F.xxhash64("v"), F.lit(salts)))
    counts = salted.filter("v IS NOT NULL").groupBy(*by, "s", "c", "v").agg(F.count("*").alias("n"))
    best = counts.groupBy(*by, "s", "c").agg(F.min_by("v", F.struct(-F.col("n"), F.col("v"))).alias("v"), F.max("n").alias("n"))
    top = best.groupBy(*by, "c").agg(F.min_by("v", F.struct(-F.col("n"), F.col("v"))).alias("v"))
    out = top.groupBy(*by).agg(*[F.max(F.when(F.col("c") == c, F.col("v"))).cast(df.schema[c].dataType).alias(c) for c in columns])
    on = F.lit(True)
    for k in by:
        on = on & F.col(f"k.{k}").eqNullSafe(F.col(f"v.{k}"))
    keys = df.select(*by).distinct()
    return keys.alias("k").join(out.alias("v"), on, "left").select(*[F.col(f"k.{k}") for k in by], *[F.col(f"v.{c}") for c in columns])


def flag_subsumed(df: DataFrame, within: list[str] | None = None) -> DataFrame:
    """Adds ``is_subsumed``: another row (of the object, if ``within``) agrees with all given values and gives more.

    Rows are put in classes by which values they give. A class can only be subsumed by one whose given
    columns contain its own, so each observed pair of such classes is one equi-join on the lesser's columns.
    """
    within = within or []
    columns = data_columns(df, within)
    if not columns:
        return df.withColumn(SUBSUMED, F.lit(False))
    bits = [F.when(F.col(c).isNotNull(), F.lit(1 << i)).otherwise(F.lit(0)).cast("long") for i, c in enumerate(columns)]
    pattern = bits[0]
    for b in bits[1:]:
        pattern = pattern + b
    rows = df.withColumn("_pattern", pattern)
    facts = rows.select("_pattern", *within, *columns).distinct()
    seen = [r[0] for r in facts.select("_pattern").distinct().collect()]  # at most 2^columns, in practice few
    hit = None
    for less, more in ((p, q) for p in seen for q in seen if p != q and p & q == p):
        given = [*within, *(c for i, c in enumerate(columns) if less >> i & 1)]
        small = facts.filter(F.col("_pattern") == less)
        large = facts.filter(F.col("_pattern") == more).select(*[F.col(c).alias(f"_{c}") for c in given]).distinct()
        on = F.lit(True)
        for c in given:
            on = on & (F.col(c) == F.col(f"_{c}"))  # a row with a null key is an object of its own
        if not given:  # a row that gives nothing is subsumed by any other
            found = small.limit(1)
            found = found if large.limit(1).count() else found.limit(0)
        else:
            found = small.join(large, on, "left_semi")
        found = found.select("_pattern", *within, *columns)
        hit = found if hit is None else hit.unionByName(found)
    if hit is None:
        return df.withColumn(SUBSUMED, F.lit(False))
    hit = hit.distinct().select(*[F.col(c).alias(f"_hit_{c}") for c in ["_pattern", *within, *columns]])
    on = F.lit(True)
    for c in ["_pattern", *within, *columns]:
        on = on & F.col(c).eqNullSafe(F.col(f"_hit_{c}"))
    joined = rows.join(hit.withColumn("_hit", F.lit(True)), on, "left")
    return joined.select(*df.columns, F.coalesce("_hit", F.lit(False)).alias(SUBSUMED))


def remove_subsumed(df: DataFrame, within: list[str] | None = None) -> DataFrame:
    return flag_subsumed(df, within).filter(~F.col(SUBSUMED)).drop(SUBSUMED)


def possible_worlds(df: DataFrame, by: str, columns: list[str], max_worlds: int = 10_000) -> DataFrame:
    """Every combination of an object's given values, with its number and whether a row shows it.

    The number of worlds is counted before any is made; more than ``max_worlds`` for one object is refused.
    """
    sets = df.groupBy(by).agg(*[F.array_sort(F.collect_set(c)).alias(c) for c in columns])
    width = F.lit(1).cast("double")
    for c in columns:
        width = width * F.greatest(F.size(c), F.lit(1))
    worst = sets.agg(F.max(width)).first()[0] or 0
    if worst > max_worlds:
        raise ValueError(f"an object has {worst:.0f} possible worlds; the limit is {max_worlds}")
    worlds = sets
    for c in columns:
        worlds = worlds.withColumn(c, F.explode_outer(c))
    number = F.row_number().over(Window.partitionBy(by).orderBy(*columns))  # within one object
    shown = df.select(by, *columns).distinct().withColumn("_shown", F.lit(True))
    on = F.col(f"w.{by}").eqNullSafe(F.col(f"s.{by}"))
    for c in columns:
        on = on & F.col(f"w.{c}").eqNullSafe(F.col(f"s.{c}"))
    joined = worlds.withColumn("world_no", number).alias("w").join(shown.alias("s"), on, "left")
    return joined.select(*[F.col(f"w.{c}").alias(c) for c in [by, *columns, "world_no"]], F.coalesce("s._shown", F.lit(False)).alias("observed"))


def override(fused: DataFrame, decisions: DataFrame, key: str) -> DataFrame:
    """Values set by hand: ``decisions`` has the key, ``col`` and ``value`` (text). People make them, so they are few."""
    columns = [c for c in fused.columns if c != key]
    wide = decisions.groupBy(key).agg(*[F.max(F.when(F.col("col") == c, F.struct(F.col("value").alias("v")))).alias(f"_{c}") for c in columns])
    joined = fused.join(wide, key, "left")
    return joined.select(key, *[F.when(F.col(f"_{c}").isNotNull(), F.col(f"_{c}.v").cast(fused.schema[c].dataType)).otherwise(F.col(c)).alias(c) for c in columns])


def keep_one(df: DataFrame, by: str | list[str], order: Column | None = None) -> DataFrame:
    """Duplicate elimination: the first row of each object as it is, the rest dropped. No sort."""
    by = [by] if isinstance(by, str) else list(by)
    order = F.struct(SOURCE_ORD, TUPLE) if order is None else order
    rest = [c for c in df.columns if c not in by]
    return df.groupBy(*by).agg(F.min_by(F.struct(*rest), order).alias("r")).select(*by, "r.*")


def min_union(df: DataFrame) -> DataFrame:
    """Outer union without copies and subsumed rows, over data columns."""
    return remove_subsumed(df.select(*data_columns(df)).distinct())


def complement_union(df: DataFrame, by: str) -> DataFrame:
    """Objects whose rows never contradict each other become one row; the others keep theirs."""
    columns = data_columns(df, [by])
    fits = df.groupBy(by).agg(F.greatest(*[F.count_distinct(c) for c in columns], F.lit(0)).alias("_kinds"), *[F.max(c).alias(c) for c in columns])
    merged = fits.filter("_kinds <= 1").select(by, *columns)
    apart = df.select(by, *columns).distinct().join(fits.filter("_kinds > 1").select(by), by, "left_semi")
    return merged.unionByName(apart)


def join_merge(left: DataFrame, right: DataFrame, on: str) -> DataFrame:
    """Full outer join on a key, common columns merged with the left side preferred."""
    both = [c for c in left.columns if c in right.columns and c != on]
    names = [on, *(c for c in left.columns if c != on), *(c for c in right.columns if c not in left.columns)]
    joined = left.alias("l").join(right.alias("r"), on, "full_outer")
    pick = lambda c: F.coalesce(F.col(f"l.{c}"), F.col(f"r.{c}")).alias(c) if c in both else F.col(c)
    return joined.select(*[pick(c) for c in names])


def consistent_only(df: DataFrame, by: str) -> DataFrame:
    """Objects about whose values no two rows disagree."""
    columns = data_columns(df, [by])
    checked = df.groupBy(by).agg(*[F.max(c).alias(c) for c in columns], F.greatest(*[F.count_distinct(c) for c in columns], F.lit(0)).alias("_kinds"))
    return checked.filter("_kinds <= 1").drop("_kinds")


def best_value_join(left: DataFrame, right: DataFrame, on: str, resolve: dict[str, Resolver], names: tuple[str, str] = ("left", "right")) -> DataFrame:
    """Match join: best value of each attribute over the rows that share the key, whatever row it comes from."""
    from fusekit.operators.transform import outer_union, tag_source

    return fuse(outer_union(tag_source(left, names[0], 0, on), tag_source(right, names[1], 1, on)), on, resolve)


def conflict_rollup(df: DataFrame, by: str) -> DataFrame:
    """Objects by column and kind of conflict, with subtotals for each column and over all."""
    columns = data_columns(df, [by])
    marks = df.groupBy(by).agg(*[mark(c).alias(c) for c in columns])
    long = marks.select(F.explode(F.array(*[F.struct(F.lit(c).alias("attribute"), F.col(c).alias("kind")) for c in columns])).alias("x")).select("x.*")
    return long.rollup("attribute", "kind").agg(F.count("*").alias("n_objects"))


def with_global_counts(df: DataFrame, column: str, name: str) -> DataFrame:
    """How often each row's value occurs in the whole attribute."""
    counts = df.filter(F.col(column).isNotNull()).groupBy(column).agg(F.count("*").alias(name))
    return df.join(counts, column, "left")


def with_global_mean(df: DataFrame, column: str, name: str) -> DataFrame:
    return df.crossJoin(F.broadcast(df.agg(F.avg(column).alias(name))))  # one row


def by_name(spec: dict[str, str | tuple]) -> dict[str, Resolver]:
    """Resolvers from names: ``{"age": "max", "address": ("choose", "crm_a")}``."""
    return {c: resolver(s) if isinstance(s, str) else resolver(*s) for c, s in spec.items()}
