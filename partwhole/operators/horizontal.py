"""Horizontal percentages: the shares of a 100 % group as columns of one row.

Plans: straight from the fact, from cells, or from the vertical result; a row
finds its column by separate tests, by the first test that holds, or by hash: a broadcast
dictionary gives each combination its ordinal. A
group whose total is zero or NULL has NULL in every column; an absent cell is 0.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.sqltext import slot_name
from ..sources.storage import insert
from ..spec import Aggregate, Horizontal, amount, rolled, share
from .vertical import join_totals

MAX_SLOTS = 10_000  # columns, and rows of a broadcast dictionary
FEW = 32  # up to so many slots a chain of tests costs less than sending a dictionary
WIDE = 48  # up to so many slots cells are transposed by one test a slot; beyond, by Spark's pivot
STRATEGIES = ("from_cells", "from_fact", "from_vertical")
DISPATCH = ("hash", "first_match", "case")
SHAPES = ("columns", "map", "array")


def slots(source: DataFrame, by: tuple[str, ...], most: int = MAX_SLOTS) -> tuple[tuple, ...]:
    """Combinations of ``by`` present, sorted, NULLs first. They become columns, so more than ``most`` is an error."""
    found = [tuple(r) for r in source.select(*by).distinct().orderBy(*[F.asc_nulls_first(c) for c in by]).limit(most + 1).collect()]
    if len(found) > most:
        raise ValueError(f"over {most} columns; use shape='map'")
    return tuple(found)


def names(t: Horizontal, found: tuple[tuple, ...]) -> list[str]:
    """A column name for each combination; names that are equal without regard to case get their number in the order of slots."""
    out, seen = [], {}
    for v in found:
        name = slot_name(t.alias, v)
        n = seen[name.lower()] = seen.get(name.lower(), 0) + 1
        while n > 1 and f"{name}_{n}".lower() in seen:
            n += 1
        out.append(name if n == 1 else f"{name}_{n}")
        seen.setdefault(out[-1].lower(), 1)
    return out


def fits(by: tuple[str, ...], values: tuple) -> Column:
    return reduce(lambda a, b: a & b, (F.col(c).eqNullSafe(F.lit(v)) for c, v in zip(by, values, strict=True)))


def ordinal(by: tuple[str, ...], found: tuple[tuple, ...]) -> Column:
    """The first combination that fits, as one chained conditional; their number for any other."""
    out = None
    for i, v in enumerate(found):
        out = F.when(fits(by, v), i) if out is None else out.when(fits(by, v), i)
    return F.lit(0) if out is None else out.otherwise(len(found))


def numbered(rows: DataFrame, by: tuple[str, ...], found: tuple[tuple, ...], at: str) -> DataFrame:
    """``rows`` with the ordinal of their combination, by a join with the broadcast dictionary; other combinations get the number of slots."""
    if len(found) <= FEW:
        return rows.withColumn(at, ordinal(by, found))
    kind = rows.select(*by).schema
    ddl = ", ".join(f"`_of_{f.name}` {f.dataType.simpleString()}" for f in kind)
    made = rows.sparkSession.createDataFrame([(*v, i) for i, v in enumerate(found)], f"{ddl}, `{at}` int")
    plain = all(x is not None for v in found for x in v)
    on = reduce(lambda a, b: a & b, ((F.col(c) == F.col(f"_of_{c}")) if plain else F.col(c).eqNullSafe(F.col(f"_of_{c}")) for c in by))
    joined = rows.join(F.broadcast(made), on, "left").drop(*[f"_of_{c}" for c in by])
    return joined.withColumn(at, F.coalesce(at, F.lit(len(found))))


def horizontal(fact: DataFrame, group_by: tuple[str, ...], t: Horizontal, aggregates: list[Aggregate] = (), strategy: str = "from_cells", dispatch: str = "hash", shape: str = "columns", max_columns: int | None = None, scale: int = 1, other_slot: bool = False) -> DataFrame | list[DataFrame]:
    """One row per 100 % group. ``shape`` map or array keeps the slots in one column; ``max_columns`` splits the result, ordinary aggregates in its first part.

    With a declared domain, values outside it count in the total only;
    ``other_slot`` adds a column for them. Without grouping columns there is one row
    (all NULL for an empty fact). Slots that are not declared are read from cells that are written once.
    """
    if strategy not in STRATEGIES or dispatch not in DISPATCH or shape not in SHAPES:
        raise ValueError(f"unknown strategy, dispatch or shape: {strategy}, {dispatch}, {shape}")
    if shape != "columns":
        return packed(fact, group_by, t, aggregates, scale, shape)
    rows, found, ready = fact, t.domain, None
    if found is None or max_columns:
        rows, ready = stored_cells(fact, group_by, (t,), aggregates)
        found = slots(rows, t.by) if found is None else found
    out = transposed(rows, group_by, [t], [found], aggregates, strategy, dispatch, scale, other_slot, ready)
    if not max_columns:
        return out
    cols = [c for c in out.columns if c not in group_by and c not in {a.alias for a in aggregates}]
    parts = [cols[a : a + max_columns] for a in range(0, len(cols), max_columns)]
    made = []
    for k, part in enumerate(parts):
        held = transposed(rows, group_by, [t], [found], aggregates if k == 0 else (), strategy, dispatch, scale, other_slot, ready, set(part))
        made.append(held.select(*group_by, *part, *[a.alias for a in aggregates if k == 0]))
    return made


def stored_cells(fact: DataFrame, group_by: tuple[str, ...], terms: tuple[Horizontal, ...], aggregates: list[Aggregate]) -> tuple[DataFrame, tuple[list[str], dict]]:
    """Cells of all BY columns together, written once: sums of each term's measure and partial results of the aggregates."""
    by = tuple(dict.fromkeys(c for t in terms for c in t.by))
    sums = [f"_m{k}" for k in range(len(terms))]
    parts = {a.alias: rolled(fact, a, f"_a{k}") for k, a in enumerate(aggregates)}
    held = fact.groupBy(*group_by, *by).agg(*[F.sum(amount(fact, t.measure, t.decimal)).alias(s) for t, s in zip(terms, sums, strict=True)], *[c.alias(n) for r in parts.values() for n, c in r.parts.items()])
    return insert(held), (sums, parts)


def transposed(rows: DataFrame, keys: tuple[str, ...], terms: list[Horizontal], found: list[tuple[tuple, ...]], aggregates: list[Aggregate], strategy: str, dispatch: str, scale: int, other_slot: bool, ready: tuple[list[str], dict] | None = None, only: set[str] | None = None) -> DataFrame:
    """The horizontal result of rows of the fact, or of written cells (``ready``: their sum columns and partial aggregates).

    ``only`` leaves out the other columns.
    """
    cells = strategy != "from_fact" or ready is not None
    parts = ready[1] if ready else {a.alias: rolled(rows, a, f"_a{k}") for k, a in enumerate(aggregates)}
    values = [F.col(s) for s in ready[0]] if ready else [amount(rows, t.measure, t.decimal) for t in terms]
    marks, held, unique = [], rows, bool(ready) and len(terms) == 1
    if dispatch == "hash" and strategy == "from_cells" and not ready and len(terms) == 1:  # a cell is looked up once, not each of its rows
        held = rows.groupBy(*keys, *terms[0].by).agg(F.sum(values[0]).alias("_m0"), *[c.alias(n) for r in parts.values() for n, c in r.parts.items()])
        values, unique = [F.col("_m0")], True
    for k, (t, f) in enumerate(zip(terms, found, strict=True)):
        marks.append(f"_at{k}")
        if dispatch == "hash":
            held = numbered(held, t.by, f, marks[-1])
        elif dispatch == "first_match":
            held = held.withColumn(marks[-1], ordinal(t.by, f))
    inputs = {n: c for r in parts.values() for n, c in (r.again if ready else r.parts).items()}
    if dispatch == "hash" and strategy != "from_vertical":
        return by_hash(held, keys, terms, found, values, marks, inputs, parts, aggregates, scale, other_slot, only, unique)
    if cells and not ready:  # cells first, then tests on them
        by = list(dict.fromkeys(c for t in terms for c in t.by))
        ats = marks if dispatch != "case" else []
        held = held.groupBy(*keys, *by, *ats).agg(*[F.sum(v).alias(f"_m{k}") for k, v in enumerate(values)], *[c.alias(n) for n, c in inputs.items()])
        values = [F.col(f"_m{k}") for k in range(len(terms))]
        inputs = {n: c for r in parts.values() for n, c in r.again.items()}
    if strategy == "from_vertical":
        return from_shares(held.withColumn("_m", values[0]), keys, terms[0], found[0], marks[0] if marks and dispatch != "case" else None, inputs, parts, aggregates, scale, other_slot, only)
    sums = []
    for k, (t, f) in enumerate(zip(terms, found, strict=True)):
        tests = [F.col(marks[k]) == i for i in range(len(f))] if dispatch != "case" else [fits(t.by, v) for v in f]
        sums += [F.sum(F.when(x, values[k])).alias(f"_s{k}_{i}") for i, x in enumerate(tests)] + [F.sum(values[k]).alias(f"_w{k}")]
    wide = held.groupBy(*keys).agg(*sums, *[c.alias(n) for n, c in inputs.items()])
    return finish(wide, keys, terms, found, parts, aggregates, scale, other_slot, only)


def by_hash(held: DataFrame, keys: tuple[str, ...], terms: list[Horizontal], found: list[tuple[tuple, ...]], values: list[Column], marks: list[str], inputs: dict[str, Column], parts: dict, aggregates: list[Aggregate], scale: int, other_slot: bool, only: set[str] | None, unique: bool) -> DataFrame:
    """One pass: rows to cells by ordinal (unless they are cells, ``unique``), cells to columns. Several terms share the pass: a row is sent to the cells of each."""
    offsets = [0]
    for f in found:
        offsets.append(offsets[-1] + len(f) + 1)  # one more for combinations outside the slots
    rest = [c for c in held.columns if c not in (*keys, *marks)]
    if len(terms) == 1:
        one = held.select(*keys, F.col(marks[0]).alias("_slot"), values[0].alias("_value"), *rest)
    else:
        kind = wide_type(values, held)
        own = F.array(*[F.struct((F.col(m) + o).alias("_slot"), v.cast(kind).alias("_value")) for m, o, v in zip(marks, offsets, values, strict=False)])
        one = held.select(*keys, F.inline(own))
    shared = inputs if len(terms) == 1 else {}
    small = one if unique else one.groupBy(*keys, "_slot").agg(F.sum("_value").alias("_value"), *[c.alias(n) for n, c in shared.items()])
    again = [c.alias(n) for r in parts.values() for n, c in r.again.items()] if shared else []
    slot, value = F.col("_slot"), F.col("_value")
    if offsets[-1] <= WIDE or again or only is not None:
        sums = []
        for k, f in enumerate(found):
            sums += [F.sum(F.when(slot == offsets[k] + i, value)).alias(f"_s{k}_{i}") for i in range(len(f))]
            sums.append(F.sum(F.when(slot.between(offsets[k], offsets[k] + len(f)), value)).alias(f"_w{k}"))
        wide = small.groupBy(*keys).agg(*sums, *again)
    else:
        wide = pivoted(small, keys, found, offsets)
    if inputs and not shared:
        wide = join_totals(wide, held.groupBy(*keys).agg(*[c.alias(n) for n, c in inputs.items()]), keys)
    return finish(wide, keys, terms, found, parts, aggregates, scale, other_slot, only)


def wide_type(values: list[Column], rows: DataFrame) -> str:
    """A type that holds the amounts of all terms."""
    kinds = [f.dataType for f in rows.select(*[v.alias(f"v{i}") for i, v in enumerate(values)]).schema]
    if len({k.simpleString() for k in kinds}) == 1:
        return kinds[0].simpleString()
    return f"decimal(38,{max(getattr(k, 'scale', 0) for k in kinds)})"


def pivoted(small: DataFrame, keys: tuple[str, ...], found: list[tuple[tuple, ...]], offsets: list[int]) -> DataFrame:
    """Cells to columns by Spark's pivot, which looks a slot up in constant time; a term's total is the sum of its columns."""
    number = list(range(offsets[-1]))
    wide = small.groupBy(*keys).pivot("_slot", number).agg(F.sum("_value"))
    out = []
    for k, f in enumerate(found):
        at = [F.col(f"`{offsets[k] + i}`") for i in range(len(f) + 1)]
        kind = wide.schema[str(offsets[k])].dataType
        live = F.filter(F.array(*at), lambda x: x.isNotNull())
        out += [c.alias(f"_s{k}_{i}") for i, c in enumerate(at[:-1])]
        out.append(F.when(F.size(live) > 0, F.aggregate(live, F.lit(0).cast(kind), lambda a, x: (a + x).cast(kind))).alias(f"_w{k}"))  # noqa: B023
    return wide.select(*keys, *out)


def from_shares(rows: DataFrame, keys: tuple[str, ...], t: Horizontal, found: tuple[tuple, ...], at: str | None, inputs: dict[str, Column], parts: dict, aggregates: list[Aggregate], scale: int, other_slot: bool, only: set[str] | None) -> DataFrame:
    """Transposes the vertical result of cells, which carries its total along: shares alone could not tell a zero total, nor an absent cell from a NULL one."""
    if keys:
        v = rows.withColumn("_whole", F.sum("_m").over(Window.partitionBy(*keys)))
    else:
        v = join_totals(rows, rows.agg(F.sum("_m").alias("_whole")), ())
    v = v.withColumn("_pct", share(F.col("_m"), F.col("_whole"), scale))
    ok = F.max("_whole").cast("double") != 0
    tests = [F.col(at) == i for i in range(len(found))] if at else [fits(t.by, x) for x in found]
    cols = names(t, found)
    shares = [F.when(ok, F.coalesce(F.max(F.when(x, F.col("_pct"))), F.lit(0.0))).alias(c) for x, c in zip(tests, cols, strict=True)]
    if other_slot:
        inside = reduce(lambda a, b: a | b, tests) if tests else F.lit(False)
        rest = F.coalesce(F.sum(F.when(~F.coalesce(inside, F.lit(False)), F.col("_m"))), F.lit(0))
        shares.append(F.when(ok, share(rest, F.max("_whole"), scale)).alias(f"{t.alias}__other"))
        cols.append(f"{t.alias}__other")
    wide = v.groupBy(*keys).agg(*shares, *[c.alias(n) for n, c in inputs.items()])
    return wide.select(*keys, *[c for c in cols if only is None or c in only], *[parts[a.alias].result.alias(a.alias) for a in aggregates])


def finish(wide: DataFrame, keys: tuple[str, ...], terms: list[Horizontal], found: list[tuple[tuple, ...]], parts: dict, aggregates: list[Aggregate], scale: int, other_slot: bool, only: set[str] | None) -> DataFrame:
    """Slot sums ``_s<term>_<slot>`` over ``_w<term>`` as shares, and the aggregates from what was carried along."""
    zero = lambda c: F.coalesce(F.col(c), F.lit(0))
    out = []
    for k, (t, f) in enumerate(zip(terms, found, strict=True)):
        out += [(c, share(zero(f"_s{k}_{i}"), F.col(f"_w{k}"), scale)) for i, c in enumerate(names(t, f))]
        if other_slot:
            kind = f"decimal(38,{getattr(wide.schema[f'_w{k}'].dataType, 'scale', 0)})"
            inside = reduce(lambda a, b: (a + b).cast(kind), (zero(f"_s{k}_{i}").cast(kind) for i in range(len(f))), F.lit(0).cast(kind))
            out.append((f"{t.alias}__other", share(F.col(f"_w{k}") - inside, F.col(f"_w{k}"), scale)))
    return wide.select(*keys, *[x.alias(c) for c, x in out if only is None or c in only], *[parts[a.alias].result.alias(a.alias) for a in aggregates])


def packed(fact: DataFrame, keys: tuple[str, ...], t: Horizontal, aggregates: list[Aggregate], scale: int, shape: str) -> DataFrame:
    """``keys, alias``: a map from the combination's text to its share, or an array of structs of the combination and its share, sorted.

    Any number of slots has one schema; a group must fit in a row. Of a declared domain exactly
    its slots are there, 0 where absent. In the text, ``_`` and ``\\`` of a value have a ``\\`` before them and a
    value that reads ``null`` is ``\\null``, so that different combinations differ.
    """
    parts = {a.alias: rolled(fact, a, f"_a{k}") for k, a in enumerate(aggregates)}
    one = fact.groupBy(*keys, *t.by).agg(F.sum(amount(fact, t.measure, t.decimal)).alias("_part"), *[c.alias(n) for r in parts.values() for n, c in r.parts.items()])
    held = one.groupBy(*keys).agg(F.sum("_part").alias("_whole"), F.collect_list(F.struct(F.struct(*t.by).alias("slot"), "_part")).alias("_all"), *[c.alias(n) for r in parts.values() for n, c in r.again.items()])
    ratio = lambda x: share(F.coalesce(x, F.lit(0)), F.col("_whole"), scale)
    entries = F.array_sort(F.transform("_all", lambda x: F.struct(x["slot"].alias("slot"), ratio(x["_part"]).alias(t.alias))))
    if t.domain is not None:
        kinds = {f.name: f.dataType for f in one.select(*t.by).schema}
        asked = F.array(*[F.struct(*[F.lit(v).cast(kinds[c]).alias(c) for c, v in zip(t.by, values, strict=True)]) for values in t.domain])
        there = lambda k: F.element_at(F.filter(entries, lambda e: e["slot"].eqNullSafe(k)), 1)[t.alias]
        absent = F.when(F.col("_whole").cast("double") != 0, F.lit(0.0))
        present = lambda k: F.exists(entries, lambda e: e["slot"].eqNullSafe(k))
        entries = F.transform(asked, lambda k: F.struct(k.alias("slot"), F.when(present(k), F.try_element_at(F.filter(entries, lambda e: e["slot"].eqNullSafe(k)), F.lit(1))[t.alias]).otherwise(absent).alias(t.alias)))
    if shape == "array":
        flat = F.transform(entries, lambda e: F.struct(*[e["slot"][c].alias(c) for c in t.by], e[t.alias].alias(t.alias)))
    else:
        escaped = lambda c: F.when(c.isNull(), F.lit("null")).when(c.cast("string") == "null", F.lit("\\null")).otherwise(F.regexp_replace(c.cast("string"), r"([_\\])", r"\\$1"))
        flat = F.map_from_entries(F.transform(entries, lambda e: F.struct(F.concat_ws("_", *[escaped(e["slot"][c]) for c in t.by]), e[t.alias])))
    return held.select(*keys, flat.alias(t.alias), *[parts[a.alias].result.alias(a.alias) for a in aggregates])


def rejoin(parts: list[DataFrame], keys: tuple[str, ...]) -> DataFrame:
    """The parts of a split result side by side again."""
    return reduce(lambda a, b: join_totals(a, b, keys), parts)


def several(fact: DataFrame, group_by: tuple[str, ...], terms: list[Horizontal], aggregates: list[Aggregate] = (), dispatch: str = "hash", scale: int = 1, other_slot: bool = False) -> DataFrame:
    """Horizontal terms with different BY lists in one pass over the fact. Ordinary aggregates, and slots that are not declared, come from cells that are written once."""
    found, rows, ready = [t.domain for t in terms], fact, None
    if any(f is None for f in found) or aggregates and len(terms) > 1:
        rows, ready = stored_cells(fact, group_by, tuple(terms), aggregates)
        found = [slots(rows, t.by) if f is None else f for t, f in zip(terms, found, strict=True)]
    return transposed(rows, group_by, terms, found, aggregates, "from_fact" if dispatch != "hash" else "from_cells", dispatch, scale, other_slot, ready)

