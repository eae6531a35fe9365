"""The symmetric join itself: results are a function of the arrivals, each exactly once."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from nway.plans.spec import JoinSpec


def prefixed(df: DataFrame, name: str) -> DataFrame:
    return df.select(*[F.col(c).alias(f"{name}_{c}") for c in df.columns])


def column_of(side: str) -> Column:
    name, _, attribute = side.partition(".")
    return F.col(f"{name}_{attribute}")


def _window(w) -> Column:
    return F.abs(F.col(f"{w.a}_{w.column}") - F.col(f"{w.b}_{w.column}")) <= w.h


def joined(spec: JoinSpec, order: tuple[str, ...] | None = None, hint: str | None = None) -> DataFrame:
    """Inner joins along a connected order; one exchange an input while the class stays the same."""
    order = spec.connected(order or spec.names)
    rows, have = prefixed(spec.inputs[order[0]], order[0]), {order[0]}
    for name in order[1:]:
        side = prefixed(spec.inputs[name], name)
        same = (lambda a, b: a.eqNullSafe(b)) if spec.null_safe else (lambda a, b: a == b)
        on = [same(column_of(a), column_of(b)) for a, b in spec.between(have, name)]
        on += [_window(w) for w in spec.windows if name in (w.a, w.b) and {w.a, w.b} <= {name, *have}]
        rows = rows.join(side.hint(hint) if hint else side, reduce(lambda a, b: a & b, on))
        have.add(name)
    return rows


def arrival_stamp(names: tuple[str, ...]) -> Column:
    return F.greatest(*[F.col(f"{n}_arr_us") for n in names])


def last_member(names: tuple[str, ...]) -> Column:
    """The input whose member arrived last, by (arr_us, input's place, seq)."""
    return F.array_max(F.array(*[F.struct(F.col(f"{n}_arr_us").alias("arr_us"), F.lit(i).alias("rank"), F.lit(n).alias("input"), F.col(f"{n}_seq").alias("seq")) for i, n in enumerate(names)]))


def symmetric_join(spec: JoinSpec, order: tuple[str, ...] | None = None, hint: str | None = None) -> DataFrame:
    """Every result with emit_us, the input (last_input) and number (last_seq) of its last member, and phase M."""
    rows = joined(spec, order, hint).withColumn("__last", last_member(spec.names))
    return rows.withColumns({"emit_us": F.col("__last.arr_us"), "last_input": F.col("__last.input"), "last_seq": F.col("__last.seq"), "phase": F.lit("M")}).drop("__last")


def brute_force(spec: JoinSpec) -> DataFrame:
    """The definition: cross product and filter; for tiny inputs only."""
    rows = reduce(lambda a, b: a.crossJoin(b), [prefixed(df, n) for n, df in spec.inputs.items()])
    tests = [column_of(a) == column_of(b) for a, b in spec.equi] + [_window(w) for w in spec.windows]
    rows = rows.filter(reduce(lambda a, b: a & b, tests))
    return rows.withColumn("emit_us", arrival_stamp(spec.names))


def salted_star(spec: JoinSpec, split: str, salt: int) -> DataFrame:
    """A star with the hot keys of one input split over `salt` slices and the other inputs replicated."""
    key = {n: spec.star_attribute(n) for n in spec.names}
    rows = prefixed(spec.inputs[split], split).withColumn("__salt", F.pmod(F.xxhash64(f"{split}_seq"), F.lit(salt)).cast("int"))
    for n in spec.names:
        if n != split:
            side = prefixed(spec.inputs[n], n).withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
            rows = rows.join(side, (rows[f"{split}_{key[split]}"] == side[f"{n}_{key[n]}"]) & (rows["__salt"] == side["__salt"])).drop(side["__salt"])
    return rows.drop("__salt").withColumn("emit_us", arrival_stamp(spec.names))


def _cross(cells: Column, axis: Column, k: int) -> Column:
    return F.flatten(F.transform(cells, lambda x: F.transform(axis, lambda y: x * k + y)))


def hypercube_join(spec: JoinSpec, shares: dict[int, int], partitions: int | None = None) -> DataFrame:
    """Non-star join in one exchange round: cells are a grid over attribute classes.

    A row goes to every cell that agrees with the hashes of the classes it has; classes it
    lacks are replicated over. Cells are joined locally, as every input is dealt by cell.
    """
    classes = spec.classes()
    cells = {}
    for n in spec.names:
        df = spec.inputs[n]
        axis = []
        for i, c in enumerate(classes):
            own = next((s.partition(".")[2] for s in sorted(c) if s.startswith(n + ".")), None)
            k = shares.get(i, 1)
            axis.append(F.array(F.pmod(F.xxhash64(F.col(own).cast("string")), F.lit(k)).cast("int")) if own else F.sequence(F.lit(0), F.lit(k - 1)))
        cell = axis[0]
        for i, a in enumerate(axis[1:], 1):
            cell = _cross(cell, a, shares.get(i, 1))
        cells[n] = df.withColumn("cell", F.explode(cell))
    keyed = JoinSpec(cells, spec.equi + tuple((f"{spec.names[0]}.cell", f"{n}.cell") for n in spec.names[1:]), spec.windows)
    rows = joined(keyed).drop(*[f"{n}_cell" for n in spec.names])
    return rows.withColumn("emit_us", arrival_stamp(spec.names))


def first_results(spec: JoinSpec, k: int) -> DataFrame:
    """The first k results of a star in emission order, from no more input than they need.

    The counting form finds the arrival at which the k-th result appears; inputs are cut
    there before anything is joined.
    """
    from nway.operators.probing import arrival_effects
    from nway.sources.tables import numbered, running_sum

    effects = numbered(arrival_effects(spec).filter("outputs > 0"), "arr_us", "rank", "seq", name="at")
    reached = running_sum(effects, "outputs", "at", name="so_far").filter(F.col("so_far") >= k).agg(F.min("arr_us").alias("cut")).first()["cut"]
    inputs = {n: df.filter(F.col("arr_us") <= reached) if reached is not None else df for n, df in spec.inputs.items()}
    order = ["emit_us", *[f"{n}_seq" for n in spec.names]]
    return symmetric_join(JoinSpec(inputs, spec.equi, spec.windows)).orderBy(*order).limit(k)
