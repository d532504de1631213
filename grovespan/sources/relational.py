"""Nested relational rows -> region-coded elements, by sums from below and offsets from above.

Every element has two ticks (its start and end), a text one; a node's width is its own two
ticks and those of all it holds.  One aggregate and one join for each level of nesting; a
document's rows are never gathered.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.regions import COLUMNS
from ..plans.bits import value_filter
from ..query.tree import Pred


@dataclass
class Leaf:
    """A value under a node; with `optional` a null value leaves the leaf out."""

    tag: str
    expr: str
    numeric: bool = False
    optional: bool = False


@dataclass
class Group:
    """A node that each row has once, with leaves of its own."""

    tag: str
    leaves: list[Leaf]


@dataclass
class Rows:
    """A node for each row of `df`.  `key` names a row, `up` are the columns that name its parent row, `order` sorts siblings."""

    tag: str
    df: DataFrame
    key: list[str]
    up: list[str] = field(default_factory=list)
    order: list[str] = field(default_factory=list)
    items: list[Leaf | Group] = field(default_factory=list)
    child: "Rows | None" = None
    node_key: str = "NULL"
    value: str | None = None
    numeric: bool = False
    #: Tables that give values of leaves only, joined last: the rows' column, the table, its key (a row each), its other columns.  No width may depend on them.
    values_of: list[tuple[str, DataFrame, str, tuple[str, ...]]] = field(default_factory=list)


@dataclass(frozen=True)
class Wanted:
    """What is encoded of a tree: the elements of some tags (None: all) and some of their columns; codes are those of the whole tree."""

    tags: frozenset[str] | None = None
    columns: tuple[str, ...] = tuple(COLUMNS)

    def has(self, tag: str) -> bool:
        return self.tags is None or tag in self.tags


ALL = Wanted()


def _leaf_width(leaf: Leaf, mode: str) -> Column:
    width = F.lit(3 if mode == "node" else 2).cast("long")
    return F.when(F.expr(leaf.expr).isNotNull(), width).otherwise(F.lit(0).cast("long")) if leaf.optional else width


def _items_width(rows: Rows, mode: str) -> Column:
    total = F.lit(0).cast("long")
    for item in rows.items:
        if isinstance(item, Group):
            total = total + 2
            for leaf in item.leaves:
                total = total + _leaf_width(leaf, mode)
        else:
            total = total + _leaf_width(item, mode)
    return total


def _own_text_width(rows: Rows, mode: str) -> int:
    return 1 if rows.value is not None and mode == "node" else 0


def _sized(rows: Rows, mode: str) -> DataFrame:
    """rows.df with _inside (width of its items), _w (whole width) and _off (widths of earlier siblings)."""
    df = rows.df.withColumn("_inside", _items_width(rows, mode) + _own_text_width(rows, mode))
    if rows.child is None:
        df = df.withColumn("_w", F.col("_inside") + 2)
    else:
        below = _sized(rows.child, mode)
        sums = below.groupBy(*[F.col(c).alias(f"_k{i}") for i, c in enumerate(rows.child.up)]).agg(F.sum("_w").alias("_cw"))
        df = df.join(sums, [F.col(k) == F.col(f"_k{i}") for i, k in enumerate(rows.key)], "left").drop(*[f"_k{i}" for i in range(len(rows.key))])
        df = df.withColumn("_w", F.col("_inside") + 2 + F.coalesce("_cw", F.lit(0))).drop("_cw")
        rows.child._sized = below  # type: ignore[attr-defined]
    if rows.up:
        earlier = Window.partitionBy(*rows.up).orderBy(*rows.order).rowsBetween(Window.unboundedPreceding, -1)
        df = df.withColumn("_off", F.coalesce(F.sum("_w").over(earlier), F.lit(0)))
    return df


def _elements(rows: Rows, placed: DataFrame, mode: str, wanted: Wanted) -> tuple[DataFrame, list[Column]]:
    """Elements of the rows, their groups and leaves as structs in the order of their starts, from columns _doc, _start, _w, _level, _up and _anc; and the rows with what these need."""
    names = [c for c in COLUMNS[1:] if c in wanted.columns]

    def _element(tag: str, kind: str, start: Column, end: Column, level: Column, parent: Column, value: Column, num: Column, key: Column, anc: Column) -> Column:
        cols = dict(zip(["tag", "kind", "start", "end", "level", "parent_start", "value", "num_value", "node_key", "anc"], [F.lit(tag), F.lit(kind), start, end, level.cast("int"), parent, value.cast("string"), num.cast("double"), key.cast("string"), anc]))
        return F.struct(*[cols[n].alias(n) for n in names])

    valued = bool({"value", "num_value"} & {*names})
    leaves = [x for item in rows.items for x in (item.leaves if isinstance(item, Group) else [item])]
    for column, table, table_key, held in rows.values_of:
        if valued and any(x.expr in held and (wanted.has(x.tag) or wanted.has("#text") and mode == "node") for x in leaves):
            placed = placed.join(table, F.col(column) == F.col(table_key), "left")
        else:
            placed = placed.withColumns({c: F.lit(None).cast(table.schema[c].dataType) for c in held})
    start, level, anc = F.col("_start"), F.col("_level"), F.col("_anc")
    key = F.expr(rows.node_key).cast("string")
    none, no_num = F.lit(None).cast("string"), F.lit(None).cast("double")
    own = F.expr(rows.value).cast("string") if rows.value is not None else none
    own_num = F.expr(rows.value).cast("double") if rows.value is not None and rows.numeric else no_num
    out = []
    if wanted.has(rows.tag):
        out.append(_element(rows.tag, "element", start, start + F.col("_w") - 1, level, F.col("_up"), own if mode == "inline" else none, own_num if mode == "inline" else no_num, key, anc))
    below = F.concat(anc, F.array(start))
    if rows.value is not None and mode == "node" and wanted.has("#text"):
        out.append(_element("#text", "text", start + 1, start + 1, level + 1, start, own, own_num, key, below))
    at = start + 1 + _own_text_width(rows, mode)

    def leaf(item: Leaf, at: Column, level: Column, up: Column, anc: Column) -> Column:
        v = F.expr(item.expr)
        num = v.cast("double") if item.numeric else no_num
        width = _leaf_width(item, mode)
        here = F.concat_ws("/", key, F.lit(item.tag))
        found = []
        if wanted.has(item.tag):
            found.append(_element(item.tag, "element", at, at + width - 1, level, up, v if mode == "inline" else none, num if mode == "inline" else no_num, here, anc))
        if mode == "node" and wanted.has("#text"):
            found.append(_element("#text", "text", at + 1, at + 1, level + 1, at, v, num, here, F.concat(anc, F.array(at))))
        out.extend(F.when(v.isNotNull(), f) if item.optional else f for f in found)
        return at + width

    for item in rows.items:
        if isinstance(item, Group):
            width = F.lit(2).cast("long")
            for x in item.leaves:
                width = width + _leaf_width(x, mode)
            if wanted.has(item.tag):
                out.append(_element(item.tag, "element", at, at + width - 1, level + 1, start, none, no_num, F.concat_ws("/", key, F.lit(item.tag)), below))
            inner = at + 1
            for x in item.leaves:
                inner = leaf(x, inner, level + 2, at, F.concat(below, F.array(at)))
            at = at + width
        else:
            at = leaf(item, at, level + 1, start, below)
    return placed, out


def _emit(rows: Rows, placed: DataFrame, mode: str, wanted: Wanted) -> DataFrame | None:
    """The elements as rows; None if none are wanted."""
    placed, out = _elements(rows, placed, mode, wanted)
    if not out:
        return None
    names = [c for c in COLUMNS[1:] if c in wanted.columns]
    flat = placed.select(F.col("_doc").alias("doc_id"), F.explode(F.array(*out)).alias("e")).where(F.col("e").isNotNull())
    return flat.select("doc_id", *[F.col(f"e.{c}") for c in names])


def _placed(root: Rows, doc_id: str, mode: str) -> Iterator[tuple[Rows, DataFrame]]:
    """The rows of each level with their document, start and width, and level, parent and ancestors."""
    placed = _sized(root, mode).withColumns({"_doc": F.expr(doc_id).cast("long"), "_start": F.lit(0).cast("long"), "_level": F.lit(1), "_up": F.lit(None).cast("long"), "_anc": F.array().cast("array<long>")})
    yield root, placed
    rows = root
    while rows.child is not None:
        ups = placed.select(*[F.col(k).alias(f"_p{i}") for i, k in enumerate(rows.key)], F.col("_doc"), F.col("_start").alias("_up"), (F.col("_start") + 1 + F.col("_inside")).alias("_base"), (F.col("_level") + 1).alias("_level"), F.concat("_anc", F.array("_start")).alias("_anc"))
        below = rows.child._sized  # type: ignore[attr-defined]
        placed = below.join(ups, [F.col(c) == F.col(f"_p{i}") for i, c in enumerate(rows.child.up)]).withColumn("_start", F.col("_base") + F.col("_off"))
        rows = rows.child
        yield rows, placed


def encode_relational(root: Rows, doc_id: str, mode: str = "inline", wanted: Wanted = ALL) -> DataFrame:
    """Elements of the documents that `root` and its children describe; `doc_id` is an expression over root.df."""
    if mode not in ("inline", "node"):
        raise ValueError("mode is inline or node")
    levels = list(_placed(root, doc_id, mode))
    some = [p for p in (_emit(rows, placed, mode, wanted) for rows, placed in levels) if p is not None]
    if not some:
        return _emit(*levels[0], mode, Wanted(None, wanted.columns)).where(F.lit(False))
    return reduce(lambda a, b: a.unionByName(b), some)


@dataclass(frozen=True)
class Place:
    """Where the elements of a tag that pass a test are told by their rows: the rows' level, ticks from a row's start, ticks of width (0: the row's own), the element's level, column of bits and bit."""

    rows: int
    after: int
    width: int
    level: int
    column: int
    bit: int


#: Tests of a level of rows that share a column of bits.
TESTS = 62


def encode_tested(root: Rows, doc_id: str, tests: dict[tuple[str, str], Pred | None]) -> tuple[dict[tuple[str, str], Place], DataFrame]:
    """Where each test (tag, its text) finds its elements, and a row for each row of the tree with an element that passes one.

    The rows are (doc_id, start, width, rows, bits_0 ...).  A row's elements lie at fixed ticks from its
    start, so they need no rows of their own; for that, each tag must stand in one place of the tree,
    no leaf may be optional and values lie inline.
    """
    places: dict[tuple[str, str], Place] = {}
    frames: list[tuple[DataFrame, dict[int, list[Column]]]] = []
    for number, (rows, placed) in enumerate(_placed(root, doc_id, "inline")):
        #: The tag, expression of the value (None: no value), whether it is a number, ticks from the start, width and level of each element of a row.
        here: list[tuple[str, str | None, bool, int, int, int]] = [(rows.tag, rows.value, rows.numeric, 0, 0, number + 1)]
        at = 1
        for item in rows.items:
            leaves = item.leaves if isinstance(item, Group) else [item]
            if any(x.optional for x in leaves):
                raise ValueError("optional leaves have no fixed place")
            inner, deep = (at + 1, 3) if isinstance(item, Group) else (at, 2)
            if isinstance(item, Group):
                here.append((item.tag, None, False, at, 2 + 2 * len(leaves), number + 2))
            here += [(x.tag, x.expr, x.numeric, inner + 2 * k, 2, number + deep) for k, x in enumerate(leaves)]
            at = inner + 2 * len(leaves) + (1 if isinstance(item, Group) else 0)
        mine = [(key, pred, e) for e in here for key, pred in tests.items() if key[0] == e[0]]
        if not mine:
            continue
        tested = {e[1] for _, pred, e in mine if pred is not None}
        for column, table, table_key, held in rows.values_of:
            if tested & {*held}:
                placed = placed.join(table, F.col(column) == F.col(table_key), "left")
        bits: dict[int, list[Column]] = {}
        for i, (key, pred, (_, expr, numeric, after, width, level)) in enumerate(mine):
            if key in places:
                raise ValueError(f"{key[0]} stands in several places")
            places[key] = Place(number, after, width, level, i // TESTS, i % TESTS)
            value = F.lit(None) if expr is None else F.expr(expr)
            passes = F.lit(True) if pred is None else value_filter(pred, value.cast("string"), (value if numeric else F.lit(None)).cast("double"))
            bits.setdefault(i // TESTS, []).append(F.when(passes, F.lit(1 << i % TESTS).cast("long")).otherwise(F.lit(0).cast("long")))
        frames.append((placed.select(F.col("_doc").alias("doc_id"), F.col("_start").alias("start"), F.col("_w").alias("width"), F.lit(number).alias("rows"), *[reduce(lambda a, b: a.bitwiseOR(b), b).alias(f"bits_{k}") for k, b in bits.items()]), bits))
    if missing := {tag for tag, _ in tests} - {tag for tag, _ in places}:
        raise ValueError(f"no rows have {', '.join(sorted(missing))}")
    names = [f"bits_{k}" for k in range(1 + max(p.column for p in places.values()))]
    parts = [f.select("doc_id", "start", "width", "rows", *[n if k in own else F.lit(0).cast("long").alias(n) for k, n in enumerate(names)]).where(reduce(lambda a, b: a | b, (F.col(n) != 0 for k, n in enumerate(names) if k in own))) for f, own in frames]
    return places, reduce(lambda a, b: a.unionByName(b), parts)


def heads_and_shapes(root: Rows, doc_id: str, mode: str = "inline") -> tuple[DataFrame, DataFrame]:
    """The codes of encode_relational in two parts, from which their soundness follows without a row for each element.

    Heads: (doc_id, start, end, level, parent_start, reach), the first element of each row of the tree
    and the greatest end of the row's other elements.  Shapes: the elements of validate_elements, a document
    for each distinct way in which the elements of a row lie as seen from their head, the head ending after them.
    """
    heads, shapes = [], []
    for rows, placed in _placed(root, doc_id, mode):
        placed, (head, *rest) = _elements(rows, placed, mode, Wanted(None, ("start", "end", "level", "parent_start", "kind")))
        start, level = head["start"], head["level"]
        reach = F.greatest(start, start, *[e["end"] for e in rest])
        heads.append(placed.select(F.col("_doc").alias("doc_id"), start.alias("start"), head["end"].alias("end"), level.alias("level"), head["parent_start"].alias("parent_start"), reach.alias("reach")))
        seen = [F.struct(F.lit(0).cast("long").alias("start"), (reach - start + 1).alias("end"), F.lit(0).alias("level"), F.lit(None).cast("long").alias("parent_start"), head["kind"].alias("kind"))]
        seen += [F.when(e.isNotNull(), F.struct((e["start"] - start).alias("start"), (e["end"] - start).alias("end"), (e["level"] - level).alias("level"), (e["parent_start"] - start).alias("parent_start"), e["kind"].alias("kind"))) for e in rest]
        shapes.append(placed.select(F.array(*seen).alias("shape")).groupBy("shape").agg(F.count(F.lit(1)).alias("n")))
    each = reduce(lambda a, b: a.unionByName(b), shapes).select(F.xxhash64("shape").alias("doc_id"), "shape").dropDuplicates(["doc_id"])
    flat = each.select("doc_id", F.explode("shape").alias("e")).where(F.col("e").isNotNull()).select("doc_id", "e.*")
    return reduce(lambda a, b: a.unionByName(b), heads), flat


def merge_documents(elements: DataFrame, root_tag: str = "root", doc_id: int = 0, groups: DataFrame | None = None, group_tags: tuple[str, ...] = ()) -> DataFrame:
    """All documents as one, in the order of their groups and ids, under a new root and one element for each group.

    Offsets come from a distributed prefix sum: documents are range-partitioned, one total for
    each partition reaches the driver, and each partition adds its own running sum; no partition
    holds all documents.  `groups` has doc_id and one column for each of `group_tags`, outermost first.
    """
    depth = len(group_tags)
    docs = elements.where(F.col("parent_start").isNull()).select("doc_id", (F.col("end") - F.col("start") + 1).alias("_w"))
    if groups is not None:
        docs = docs.join(groups.select("doc_id", *[F.col(t).cast("string").alias(f"_g{i}") for i, t in enumerate(group_tags)]), "doc_id")
    keys = [f"_g{i}" for i in range(depth)]
    docs = docs.withColumns({"_lead": F.lit(0), "_trail": F.lit(0)})
    for i in range(depth):
        ends = docs.groupBy(*keys[: i + 1]).agg(F.min("doc_id").alias("_a"), F.max("doc_id").alias("_b"))
        # Ids order the documents inside the innermost group only, so the first of an outer group is that of its first inner group.
        if i + 1 < depth:
            inner = docs.groupBy(*keys[: i + 1]).agg(F.min(F.struct(*keys[i + 1 :], "doc_id")).alias("a"), F.max(F.struct(*keys[i + 1 :], "doc_id")).alias("b"))
            ends = inner.select(*keys[: i + 1], F.col("a.doc_id").alias("_a"), F.col("b.doc_id").alias("_b"))
        docs = docs.join(ends, keys[: i + 1]).withColumns({"_lead": F.col("_lead") + (F.col("doc_id") == F.col("_a")).cast("int"), "_trail": F.col("_trail") + (F.col("doc_id") == F.col("_b")).cast("int")}).drop("_a", "_b")
    ordered = docs.repartitionByRange(*keys, "doc_id").sortWithinPartitions(*keys, "doc_id").withColumn("_part", F.spark_partition_id()).withColumn("_all", F.col("_lead") + F.col("_w") + F.col("_trail"))
    from ..plans.lineage import cut

    ordered = cut(ordered)
    totals = {r["_part"]: r["n"] for r in ordered.groupBy("_part").agg(F.sum("_all").alias("n")).collect()}
    running, base = 1, {}
    for p in sorted(totals):
        base[p] = running
        running += totals[p]
    earlier = Window.partitionBy("_part").orderBy(*keys, "doc_id").rowsBetween(Window.unboundedPreceding, -1)
    before = F.create_map(*[x for p, b in base.items() for x in (F.lit(p), F.lit(b).cast("long"))]) if base else F.create_map(F.lit(0), F.lit(1).cast("long"))
    offsets = ordered.select("doc_id", *keys, "_w", "_lead", "_trail", (F.element_at(before, F.col("_part")) + F.coalesce(F.sum("_all").over(earlier), F.lit(0)) + F.col("_lead")).alias("_at"))
    levels = depth + 1
    group_rows = None
    spans = []
    for i in range(depth):
        # An outer group opens as many ticks before its first document as groups open there inside it.
        span = offsets.groupBy(*keys[: i + 1]).agg((F.min("_at") - (depth - i)).alias("s"), (F.max(F.col("_at") + F.col("_w")) - 1 + (depth - i)).alias("e"))
        spans.append(span)
    up_start = F.lit(0).cast("long")
    for i, span in enumerate(spans):
        up = spans[i - 1].select(*keys[:i], F.col("s").alias("u")) if i else None
        named = span.join(up, keys[:i]) if up is not None else span.withColumn("u", up_start)
        anc = F.array(F.lit(0).cast("long")) if i == 0 else F.array(F.lit(0).cast("long"), *[F.col(f"a{j}") for j in range(i)])
        for j in range(i):
            named = named.join(spans[j].select(*keys[: j + 1], F.col("s").alias(f"a{j}")), keys[: j + 1])
        part = named.select(F.lit(doc_id).cast("long").alias("doc_id"), F.col("s").alias("start"), F.col("e").alias("end"), F.lit(i + 2).alias("level"), F.col("u").alias("parent_start"), F.lit(group_tags[i]).alias("tag"), F.lit("element").alias("kind"), F.col(keys[i]).alias("value"), F.lit(None).cast("double").alias("num_value"), F.concat_ws("/", *keys[: i + 1]).alias("node_key"), anc.alias("anc"))
        group_rows = part if group_rows is None else group_rows.unionByName(part)
    ups = offsets.select(F.col("doc_id").alias("_d"), *keys, "_at")
    for i, span in enumerate(spans):
        ups = ups.join(span.select(*keys[: i + 1], F.col("s").alias(f"_a{i}")), keys[: i + 1])
    anc0 = F.array(F.lit(0).cast("long"), *[F.col(f"_a{i}") for i in range(depth)])
    ups = ups.select("_d", "_at", anc0.alias("_anc0"))
    moved = elements.join(ups, F.col("doc_id") == F.col("_d")).select(
        F.lit(doc_id).cast("long").alias("doc_id"), (F.col("start") + F.col("_at")).alias("start"), (F.col("end") + F.col("_at")).alias("end"), (F.col("level") + levels).cast("int").alias("level"),
        F.coalesce(F.col("parent_start") + F.col("_at"), F.element_at("_anc0", -1)).alias("parent_start"), "tag", "kind", "value", "num_value", "node_key",
        F.concat("_anc0", F.transform("anc", lambda x: x + F.col("_at"))).alias("anc"),
    )
    spark = elements.sparkSession
    from ..functions.regions import ELEMENTS

    root = spark.createDataFrame([(doc_id, 0, running, 1, None, root_tag, "element", None, None, root_tag, [])], ELEMENTS)
    out = root.unionByName(moved)
    return out.unionByName(group_rows) if group_rows is not None else out
