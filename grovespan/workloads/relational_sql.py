"""SQL on base tables for queries over the customer and order trees: joins and EXISTS on keys, no region codes.

Made independently of the plans, so that the two can be held against each other.
"""

from __future__ import annotations

from ..query.tree import AllOf, Node, Step, Twig

LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"
#: The views that the SQL reads: orders with their leaves, lines with a rank, a value and their parts and suppliers.
VIEWS = f"""WITH ord AS (
  SELECT *, CAST(year(o_orderdate) AS BIGINT) AS o_year, CAST(floor(o_totalprice / 50000) AS BIGINT) AS o_band FROM orders
), line AS (
  SELECT lineitem.*, p_brand, p_type, p_size, s_nationkey,
    row_number() OVER (PARTITION BY l_orderkey ORDER BY {LINE_ORDER}) AS line_rank,
    (l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 1299709 + l_linenumber * 15485863) % 1000 + 1 AS v
  FROM lineitem LEFT JOIN part ON l_partkey = p_partkey LEFT JOIN supplier ON l_suppkey = s_suppkey
)"""

LEAVES = {
    "customer": {"segment": "c_mktsegment", "nation": "c_nationkey"},
    "order": {"status": "o_orderstatus", "priority": "o_orderpriority", "year": "o_year", "band": "o_band"},
    "line": {"qty": "l_quantity", "flag": "l_returnflag", "lstatus": "l_linestatus", "disc": "l_discount", "v": "v"},
    "part": {"brand": "p_brand", "ptype": "p_type", "size": "p_size"},
    "supplier": {"snation": "s_nationkey"},
}
GROUPS = {"line": ("part", "supplier")}
CHILD = {"customer": "order", "order": "line"}
SOURCE = {"customer": "customer", "order": "ord", "line": "line"}
JOIN = {"order": "{c}.o_custkey = {p}.c_custkey", "line": "{c}.l_orderkey = {p}.o_orderkey"}
KEY = {"customer": "CAST({a}.c_custkey AS VARCHAR)", "order": "CAST({a}.o_orderkey AS VARCHAR)", "line": "{a}.l_orderkey || '-' || {a}.line_rank"}


class Compiler:
    def __init__(self) -> None:
        self.n = 0

    def alias(self) -> str:
        self.n += 1
        return f"t{self.n}"

    @staticmethod
    def test(column: str, s: Step) -> str:
        if s.pred is None:
            return f"{column} IS NOT NULL"
        show = lambda v: "'" + v + "'" if isinstance(v, str) else str(v)
        op, v = s.pred.op, s.pred.value
        if op == "in":
            return f"{column} IN ({', '.join(map(show, v))})"
        if op == "between":
            return f"{column} BETWEEN {show(v[0])} AND {show(v[1])}"
        if op == "rlike":
            return f"regexp_matches({column}, {show(v)})"
        return f"{column} {'<>' if op == '!=' else op} {show(v)}" if op != "like" else f"{column} LIKE {show(v)}"

    def holds(self, n: Node, kind: str, a: str) -> str:
        if isinstance(n, Step):
            return self.exists(n, kind, a)
        word = " AND " if isinstance(n, AllOf) else " OR "
        return "(" + word.join(self.holds(c, kind, a) for c in n.children) + ")"

    def all_hold(self, s: Step, kind: str, a: str) -> str:
        return " AND ".join([self.holds(c, kind, a) for c in s.children] or ["TRUE"])

    def exists(self, s: Step, kind: str, a: str) -> str:
        """Whether row `a` of a node has what the step asks for below it."""
        ways = []
        leaf = LEAVES[kind].get(s.tag)
        if leaf:
            ways.append(self.test(f"{a}.{leaf}", s))
        for g in GROUPS.get(kind, ()):
            if s.tag == g:
                ways.append(f"({self.all_hold(s, g, a)})")
            elif s.axis == "//" and s.tag in LEAVES[g]:
                ways.append(self.test(f"{a}.{LEAVES[g][s.tag]}", s))
        below = CHILD.get(kind)
        if below and (s.tag == below or s.axis == "//"):
            b = self.alias()
            inner = self.all_hold(s, below, b) if s.tag == below else self.exists(s, below, b)
            if inner != "FALSE":
                ways.append(f"EXISTS (SELECT 1 FROM {SOURCE[below]} {b} WHERE {JOIN[below].format(c=b, p=a)} AND {inner})")
        return "(" + " OR ".join(ways) + ")" if ways else "FALSE"

    def outputs(self, q: Twig) -> tuple[str, dict[str, str]]:
        """FROM ... WHERE of the output twigs, and the key expression of each output step that is a row of its own."""
        root = q.root
        a = self.alias()
        froms, wheres, keys = [f"{SOURCE[root.tag]} {a}"], [], {root.name: KEY[root.tag].format(a=a)}
        if root.pred is not None:
            raise ValueError("a root has no value")

        def visit(s: Step, kind: str, a: str) -> None:
            for c in s.children:
                if not isinstance(c, Step):
                    wheres.append(self.holds(c, kind, a))
                    continue
                chain = [kind]
                # The way down to the output step: over child rows, as far as the tag stands.
                while c.tag not in LEAVES[chain[-1]] and c.tag not in GROUPS.get(chain[-1], ()) and CHILD.get(chain[-1]) != c.tag and not any(c.tag in LEAVES[g] for g in GROUPS.get(chain[-1], ())):
                    chain.append(CHILD[chain[-1]])
                here = a
                for k in chain[1:]:
                    b = self.alias()
                    froms.append(f"JOIN {SOURCE[k]} {b} ON {JOIN[k].format(c=b, p=here)}")
                    here = b
                at = chain[-1]
                if c.tag in LEAVES[at]:
                    wheres.append(self.test(f"{here}.{LEAVES[at][c.tag]}", c))
                elif c.tag in GROUPS.get(at, ()):
                    visit(c, c.tag, here)
                elif CHILD.get(at) == c.tag:
                    b = self.alias()
                    froms.append(f"JOIN {SOURCE[c.tag]} {b} ON {JOIN[c.tag].format(c=b, p=here)}")
                    keys[c.name] = KEY[c.tag].format(a=b)
                    visit(c, c.tag, b)
                else:
                    g = next(g for g in GROUPS[at] if c.tag in LEAVES[g])
                    wheres.append(self.test(f"{here}.{LEAVES[g][c.tag]}", c))

        visit(root, root.tag, a)
        return f"FROM {' '.join(froms)} WHERE {' AND '.join(wheres) or 'TRUE'}", keys


def twigs_sql(q: Twig) -> str:
    """All output twigs by the keys of their rows (leaves and groups stand once in a row)."""
    body, keys = Compiler().outputs(q)
    return f"{VIEWS}\nSELECT {', '.join(f'{e} AS {n}_key' for n, e in keys.items())} {body}"


def last_sql(q: Twig, name: str | None = None) -> str:
    body, keys = Compiler().outputs(q)
    n = name or q.last_name
    return f"{VIEWS}\nSELECT DISTINCT {keys[n]} AS node_key {body}"


def counts_sql(queries: list[Twig], label: str = "query_no") -> str:
    """(query_no, n): the number of output twigs of each query."""
    parts = []
    for k, q in enumerate(queries):
        body, _ = Compiler().outputs(q)
        parts.append(f"SELECT CAST({k} AS INT) AS {label}, count(*) AS n {body}")
    return f"{VIEWS}\n" + "\nUNION ALL\n".join(parts)


def row_steps(q: Twig) -> list[str]:
    return list(Compiler().outputs(q)[1])
