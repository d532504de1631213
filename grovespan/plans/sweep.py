"""Holistic matching as DataFrame plans: which elements satisfy which step.

`sweep` (the default) reads the elements once, deals them out by document once and sorts them
once by descending start.  Steps are settled from the leaves up.  For a descendant edge each
element looks at the first satisfied element after it (a running last value over the descending
order, which is linear; the ascending look-ahead would be quadratic): if it starts before the
element ends, the edge holds.  Where all edges of a block are such, the block is one comparison
of its gate with the element's end.  A child edge is a running maximum inside families (an
element with its children), in the same exchange.  However an OR is nested, no element is read twice.

`ancestors` pushes hits up by exploding ancestor arrays, with partial aggregates and no sort.
`semijoin` is plain relational algebra: semi joins for steps, unions of keys for OR.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..query.tree import CHILD, DESCENDANT, AllOf, AnyOf, Node, Step, Twig
from .bits import FAR, bit, formula_column, gate_column, membership

#: Documents too large for one task are dealt out in ranges of starts instead, see ranges.py.
DOC = "doc_id"


def heights(twig: Twig) -> dict[int, list[Step]]:
    out: dict[int, list[Step]] = {}

    def height(s: Step) -> int:
        h = 1 + max((height(c) for c in twig.step_children(s)), default=-1)
        out.setdefault(h, []).append(s)
        return h

    height(twig.root)
    return out


def all_descendant(node: Node) -> bool:
    """Whether the nearest steps of a block are all on the descendant axis."""
    if isinstance(node, Step):
        return node.axis == DESCENDANT
    return all(map(all_descendant, node.children))


def _next_start(df: DataFrame, steps: list[Step]) -> DataFrame:
    """nx_<step>: the start of the first element after each that satisfies the step; one window for all of them."""
    w = Window.partitionBy(DOC).orderBy(F.col("start").desc()).rowsBetween(Window.unboundedPreceding, -1)
    new = [F.coalesce(F.last(F.when(F.col(bit("sat", s)), F.col("start")), ignorenulls=True).over(w), F.lit(FAR)).alias(bit("nx", s)) for s in steps]
    return df.select("*", *new)


def _children_hit(df: DataFrame, steps: list[Step]) -> DataFrame:
    """ch_<step>: whether an element has a child that satisfies the step.

    Each element goes into its parent's family and, if it may be a parent, heads its own; the
    families of a document lie in its partition, so nothing is exchanged.
    """
    any_hit = reduce(lambda a, b: a | b, (F.col(bit("sat", s)) for s in steps))
    roles = F.array(F.struct(F.col("start").alias("family"), F.lit(True).alias("head")), F.struct(F.col("parent_start").alias("family"), F.lit(False).alias("head")))
    wanted = F.filter(roles, lambda r: r["head"] | (any_hit & r["family"].isNotNull()))
    both = df.select("*", F.explode(wanted).alias("role")).select("*", F.col("role.family").alias("family"), F.col("role.head").alias("head")).drop("role")
    w = Window.partitionBy(DOC, "family")
    hits = [F.coalesce(F.max(F.when(~F.col("head"), F.col(bit("sat", s)))).over(w), F.lit(False)).alias(bit("ch", s)) for s in steps]
    return both.select("*", *hits).where("head").drop("family", "head")


def _settle(df: DataFrame, steps: list[Step], keep: bool = True) -> DataFrame:
    """sat_<step> of steps whose children are settled."""

    def truth(c: Step):
        return F.col(bit("ch", c)) if c.axis == CHILD else F.col(bit("nx", c)) < F.col("end")

    def holds(c: Node):
        if all_descendant(c):
            return gate_column(c, lambda s: F.col(bit("nx", s))) < F.col("end")
        return formula_column(c, truth)

    sats = []
    for s in steps:
        ok = reduce(lambda a, b: a & b, (holds(c) for c in s.children), F.col(bit("in", s)))
        sats.append(ok.alias(bit("sat", s)))
    return df.select("*", *sats)


def sweep(elements: DataFrame, twig: Twig, distribute: bool = True) -> DataFrame:
    """Elements with sat_<step> for each step; one exchange by document (none if already dealt out so)."""
    df = membership(elements, twig)
    if distribute:
        df = df.repartition(DOC)
    layers = heights(twig)
    for h in range(max(layers) + 1):
        steps = layers[h]
        kids = [c for s in steps for c in twig.step_children(s)]
        by_child, by_descent = [c for c in kids if c.axis == CHILD], [c for c in kids if c.axis == DESCENDANT]
        if by_child:
            df = _children_hit(df, by_child)
        if by_descent:
            df = _next_start(df, by_descent)
        df = _settle(df, steps)
        df = df.drop(*[bit(k, c) for c in kids for k in ("nx", "ch")])
    return df.drop(*[bit("in", s) for s in twig.steps])


def ancestors(elements: DataFrame, twig: Twig) -> DataFrame:
    """The same columns by exploding ancestor arrays (column anc) and boolean aggregates."""
    df = membership(elements, twig)
    layers = heights(twig)
    for h in range(max(layers) + 1):
        steps = layers[h]
        kids = [c for s in steps for c in twig.step_children(s)]
        for axis in (CHILD, DESCENDANT):
            some = [c for c in kids if c.axis == axis]
            if not some:
                continue
            up = F.explode("anc") if axis == DESCENDANT else F.col("parent_start")
            hit = reduce(lambda a, b: a | b, (F.col(bit("sat", c)) for c in some))
            hits = df.where(hit).select(F.col(DOC).alias("h_doc"), up.alias("h_start"), *[bit("sat", c) for c in some]).where("h_start IS NOT NULL")
            hits = hits.groupBy("h_doc", "h_start").agg(*[F.max(bit("sat", c)).alias(bit("hit", c)) for c in some])
            df = df.join(hits, (F.col(DOC) == F.col("h_doc")) & (F.col("start") == F.col("h_start")), "left").drop("h_doc", "h_start")
        sats = [reduce(lambda a, b: a & b, (formula_column(c, lambda x: F.col(bit("hit", x))) for c in s.children), F.col(bit("in", s))).alias(bit("sat", s)) for s in steps]
        df = df.select("*", *sats).drop(*[bit("hit", c) for c in kids])
    return df.drop(*[bit("in", s) for s in twig.steps])


def semijoin(elements: DataFrame, twig: Twig) -> DataFrame:
    """The same columns by semi joins on region conditions; OR by union of keys, AND by semi joins in turn."""
    base = membership(elements, twig)
    keep = ["doc_id", "start", "end", "level", "parent_start"]
    found: dict[int, DataFrame] = {}

    def under(parents: DataFrame, n: Node) -> DataFrame:
        if isinstance(n, Step):
            c = found[id(n)].select(F.col("doc_id").alias("c_doc"), F.col("start").alias("c_start"), F.col("parent_start").alias("c_up"))
            on = [F.col("doc_id") == F.col("c_doc")]
            on += [F.col("start") == F.col("c_up")] if n.axis == CHILD else [F.col("start") < F.col("c_start"), F.col("c_start") < F.col("end")]
            return parents.join(c, reduce(lambda a, b: a & b, on), "left_semi")
        if isinstance(n, AllOf):
            return reduce(under, n.children, parents)
        return reduce(lambda a, b: a.unionByName(b), (under(parents, c) for c in n.children)).distinct()

    for h, steps in sorted(heights(twig).items()):
        for s in steps:
            found[id(s)] = reduce(under, s.children, base.where(bit("in", s)).select(*keep))
    out = base
    for s in twig.steps:
        keys = found[id(s)].select(F.col("doc_id").alias("s_doc"), F.col("start").alias("s_start"), F.lit(True).alias(bit("sat", s)))
        out = out.join(keys, (F.col("doc_id") == F.col("s_doc")) & (F.col("start") == F.col("s_start")), "left").drop("s_doc", "s_start").withColumn(bit("sat", s), F.coalesce(bit("sat", s), F.lit(False)))
    return out.drop(*[bit("in", s) for s in twig.steps])


STRATEGIES = {"sweep": sweep, "ancestors": ancestors, "semijoin": semijoin}


def satisfy(elements: DataFrame, twig: Twig, strategy: str = "auto") -> DataFrame:
    """Elements with sat_<step> columns.  `auto` is the sweep: one scan, one exchange, one sort for any formula."""
    if strategy == "ranges":
        from .ranges import sweep_ranges

        return sweep_ranges(elements, twig)
    return STRATEGIES["sweep" if strategy == "auto" else strategy](elements, twig)


def reach(marked: DataFrame, twig: Twig, steps: list[Step]) -> DataFrame:
    """ok_<step> along a chain of steps from the root: satisfied, and below an element that is ok for the step above.

    Going down needs no join either: over ascending starts the greatest end of the ok elements
    before says whether one of them contains this element.
    """
    df = marked.select("*", F.col(bit("sat", steps[0])).alias(bit("ok", steps[0])))
    for up, s in zip(steps, steps[1:]):
        if s.axis == DESCENDANT:
            w = Window.partitionBy(DOC).orderBy("start").rowsBetween(Window.unboundedPreceding, -1)
            inside = F.coalesce(F.max(F.when(F.col(bit("ok", up)), F.col("end"))).over(w), F.lit(-1)) > F.col("start")
            df = df.select("*", (F.col(bit("sat", s)) & inside).alias(bit("ok", s)))
        else:
            # A child below ok parents: families again, this time from the head to its children.
            roles = F.array(F.struct(F.col("start").alias("family"), F.lit(True).alias("head")), F.struct(F.col("parent_start").alias("family"), F.lit(False).alias("head")))
            wanted = F.filter(roles, lambda r: (~r["head"]) | F.col(bit("ok", up)))
            both = df.select("*", F.explode(wanted).alias("role")).select("*", F.col("role.family").alias("family"), F.col("role.head").alias("head")).drop("role")
            below = F.max(F.when(F.col("head"), F.lit(True))).over(Window.partitionBy(DOC, "family"))
            df = both.select("*", (F.col(bit("sat", s)) & F.coalesce(below, F.lit(False)) & F.col("family").isNotNull()).alias(bit("ok", s))).where(~F.col("head")).drop("family", "head")
    return df
