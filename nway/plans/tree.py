"""Plans whose nodes join two or more children; baselines; counters of their operations."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from nway.operators.exact import arrival_stamp, column_of, joined, prefixed
from nway.plans.spec import JoinSpec


@dataclass(frozen=True)
class PlanNode:
    """A leaf (input name) or a join of its children."""

    name: str | None = None
    children: tuple[PlanNode, ...] = ()

    def leaves(self) -> tuple[str, ...]:
        return (self.name,) if self.name else tuple(x for c in self.children for x in c.leaves())

    def nodes(self) -> list[PlanNode]:
        return [] if self.name else [x for c in self.children for x in c.nodes()] + [self]

    def __str__(self) -> str:
        return self.name or "(" + " ".join(map(str, self.children)) + ")"


def node(*children) -> PlanNode:
    return PlanNode(children=tuple(c if isinstance(c, PlanNode) else PlanNode(c) for c in children))


def flat(names) -> PlanNode:
    return node(*names)


def left_deep(names) -> PlanNode:
    return reduce(node, names)


def right_deep(names) -> PlanNode:
    return reduce(lambda a, b: node(b, a), reversed(names))


def bushy(*pairs) -> PlanNode:
    return reduce(node, [node(*p) if isinstance(p, tuple) else p for p in pairs])


def placed(names, moving: str, placement: str) -> PlanNode:
    """Left-deep tree with one input at the bottom ('low') or joined last ('high')."""
    rest = [n for n in names if n != moving]
    return left_deep([moving, *rest] if placement == "low" else [*rest, moving])


def stars_then_bridge(*stars) -> PlanNode:
    return node(*[node(*s) for s in stars])


def connected_orders(spec: JoinSpec, plan: PlanNode) -> bool:
    try:
        for n in plan.nodes():
            spec.part(n.leaves())
        return True
    except ValueError:
        return False


def execute(spec: JoinSpec, plan: PlanNode) -> DataFrame:
    """Runs a plan node by node; results carry emit_us."""
    return _node(spec, plan).withColumn("emit_us", arrival_stamp(plan.leaves()))


def _node(spec: JoinSpec, plan: PlanNode) -> DataFrame:
    if plan.name:
        return prefixed(spec.inputs[plan.name], plan.name)
    if all(c.name for c in plan.children):
        return joined(spec.part(plan.leaves()))
    rows, have = _node(spec, plan.children[0]), set(plan.children[0].leaves())
    for child in plan.children[1:]:
        on: list[Column] = []
        for n in child.leaves():
            on += [column_of(a) == column_of(b) for a, b in spec.between(have, n)]
        on += [F.abs(F.col(f"{w.a}_{w.column}") - F.col(f"{w.b}_{w.column}")) <= w.h for w in spec.windows if (w.a in have) != (w.b in have) and {w.a, w.b} <= have | set(child.leaves())]
        rows = rows.join(_node(spec, child), reduce(lambda a, b: a & b, on))
        have |= set(child.leaves())
    return rows


def counted(spec: JoinSpec, plan: PlanNode, chunk_us: int = 60_000_000) -> DataFrame:
    """(key, arr_us, n): what a symmetric plan of a star puts out, as numbers of tuples by key and time, node by node.

    Tuples of equal key and time go on as one row with their number. An arrival meets the
    sum of what the node's other children brought before it; prefixes of a key's time line
    are taken chunk by chunk. No result is built.
    """
    if plan.name:
        rows = spec.inputs[plan.name].select(F.col(spec.star_attribute(plan.name)).alias("key"), F.col("arr_us").cast("long").alias("arr_us")).filter("key is not null")
        return rows.groupBy("key", "arr_us").agg(F.count("*").alias("n"))
    places = range(len(plan.children))
    rows = reduce(DataFrame.unionByName, [counted(spec, c, chunk_us).withColumn("place", F.lit(i)) for i, c in enumerate(plan.children)]).withColumn("__c", F.floor(F.col("arr_us") / chunk_us))
    of = lambda i: F.when(F.col("place") == i, F.col("n")).otherwise(0)
    chunks = Window.partitionBy("key").orderBy("__c").rowsBetween(Window.unboundedPreceding, -1)
    ahead = rows.groupBy("key", "__c").agg(*[F.sum(of(i)).alias(f"__n{i}") for i in places]).select("key", "__c", *[F.coalesce(F.sum(f"__n{i}").over(chunks), F.lit(0)).alias(f"__a{i}") for i in places])
    before = Window.partitionBy("key", "__c").orderBy("arr_us", "place").rowsBetween(Window.unboundedPreceding, -1)
    seen = {f"__s{i}": F.coalesce(F.sum(of(i)).over(before), F.lit(0)) + F.col(f"__a{i}") for i in places}
    made = reduce(lambda a, b: a * b, [F.when(F.col("place") == i, F.col("n")).otherwise(F.col(f"__s{i}")) for i in places])
    return rows.join(ahead, ["key", "__c"]).withColumns(seen).withColumn("made", made).filter("made > 0").groupBy("key", "arr_us").agg(F.sum("made").cast("long").alias("n"))


def node_sizes(spec: JoinSpec, plan: PlanNode) -> dict[str, int]:
    """Rows of every input and node; one count a node."""
    out = {n: spec.inputs[n].count() for n in plan.leaves()}
    for x in plan.nodes():
        out[str(x)] = _node(spec, x).count()
    return out


def op_counts(spec: JoinSpec, plan: PlanNode) -> DataFrame:
    """(plan, node, hashes, moves, comparisons): one hash and move a tuple that enters an operator;
    comparisons are the members of equal key met, i.e. the rows each look-up step builds."""
    rows = []
    for x in plan.nodes():
        entering = sum(spec.inputs[c.name].count() if c.name else _node(spec, c).count() for c in x.children)
        met = 0
        for k in range(2, len(x.children) + 1):
            met += _node(spec, PlanNode(children=x.children[:k])).count()
        rows.append((str(plan), str(x), entering, entering, met))
    spark = next(iter(spec.inputs.values())).sparkSession
    return spark.createDataFrame(rows, "plan string, node string, hashes long, moves long, comparisons long")


def star_counts(spec: JoinSpec, plan: PlanNode) -> DataFrame:
    """hashes and moves of a star's plan from key counts alone; no intermediate result is built."""
    per = None
    for n in plan.leaves():
        c = spec.inputs[n].groupBy(F.col(spec.star_attribute(n)).alias("key")).agg(F.count("*").alias(f"n_{n}"))
        per = c if per is None else per.join(c, "key", "full")
    size = lambda leaves: F.coalesce(F.sum(reduce(lambda a, b: a * b, [F.coalesce(F.col(f"n_{n}"), F.lit(0)) for n in leaves])), F.lit(0))
    total = reduce(lambda a, b: a + b, [size(c.leaves()) for x in plan.nodes() for c in x.children])
    return per.agg(total.cast("long").alias("hashes")).select(F.lit(str(plan)).alias("plan"), "hashes", F.col("hashes").alias("moves"))


# ---- baselines ----


def blocking_tree(spec: JoinSpec, names: tuple[str, ...]) -> DataFrame:
    """Left-deep tree of build-and-probe joins: the first input probes, the others build.

    A result appears when its probe tuple has arrived and every build input has ended.
    """
    ends = {n: spec.inputs[n].agg(F.max("arr_us")).first()[0] or 0 for n in names[1:]}
    rows = joined(spec.part(names), names, hint="shuffle_hash")
    return rows.withColumn("emit_us", F.greatest(F.col(f"{names[0]}_arr_us"), F.lit(max(ends.values())).cast("long")))


def symmetric_tree(spec: JoinSpec, plan: PlanNode) -> DataFrame:
    return execute(spec, plan)


def hybrid_hash(spec: JoinSpec, parts: int, resident: int) -> DataFrame:
    """Two inputs: partitions below `resident` are joined as the probe side arrives, the others at the end."""
    from nway.operators.residency import part_of

    build, probe = spec.names
    end = {n: spec.inputs[n].agg(F.max("arr_us")).first()[0] or 0 for n in spec.names}
    rows = joined(spec).withColumn("part", part_of(F.col(f"{build}_{spec.star_attribute(build)}"), parts))
    now = F.greatest(F.col(f"{probe}_arr_us"), F.lit(end[build])).cast("long")
    later = (F.lit(max(end.values()) + 1) + F.col("part")).cast("long")
    return rows.withColumn("phase", F.when(F.col("part") < resident, "M").otherwise("C")).withColumn("emit_us", F.when(F.col("phase") == "M", now).otherwise(later))


def spill_tree(spec: JoinSpec, names: tuple[str, ...], quota: int, parts: int = 16) -> DataFrame:
    """Binary three-phase tree: each node keeps `quota` tuples a side, intermediates take memory too.

    Levels are evaluated bottom-up; a node's output arrives at its parent when it was emitted.
    Inputs may be linked by several attribute classes, one of them at each node.
    """
    from nway.operators.phases import three_phase
    from nway.operators.residency import residency
    from nway.sources.tables import numbered

    used = {n: sorted({s.partition(".")[2] for c in spec.classes() for s in c if s.startswith(n + ".")}) for n in names}
    held = lambda side: F.col(side.replace(".", "__"))
    slim = lambda n: spec.inputs[n].select("seq", "arr_us", *[F.col(a).alias(f"{n}__{a}") for a in used[n]], F.array(F.col("seq")).alias("members"))
    order = spec.connected(tuple(names))
    low, carried = slim(order[0]), [f"{order[0]}__{a}" for a in used[order[0]]]
    for i, n in enumerate(order[1:], 1):
        (left, right), *others = spec.between(set(order[:i]), n)
        if others:
            raise ValueError(f"{n} is linked by more than one attribute")
        sides = {"l": low.withColumn("key", held(left)), "r": slim(n).withColumn("key", held(right))}
        rows = three_phase(residency(JoinSpec(sides, (("l.key", "r.key"),)), "fifo", quota, parts))
        mine = [f"{n}__{a}" for a in used[n]]
        members = F.concat("l_members", "r_members").alias("members")
        out = rows.select(F.col("emit_us").alias("arr_us"), members, "phase", *[F.col(f"l_{c}").alias(c) for c in carried], *[F.col(f"r_{c}").alias(c) for c in mine])
        carried += mine
        if i < len(order) - 1:
            low = numbered(out.drop("phase"), "arr_us", "members")
    return out.select(F.col("arr_us").alias("emit_us"), "members", "phase")
