"""Graph views of the base tables.

Each view is one piece of SQL over named tables, run by Spark on the parquet files; a comparison engine can run
the same definition, and then recompute everything else on its own.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from .tables import load

CHAIN3, CHAIN5 = ((1, 2), (2, 3)), ((1, 2), (2, 3), (3, 4), (4, 5))
TREE8 = ((1, 2), (2, 3), (2, 4), (3, 5), (4, 6), (6, 7), (6, 8))


@dataclass(frozen=True)
class View:
    """SQL with ``{table}`` in place of each table it reads."""

    sql: str
    tables: tuple[str, ...]

    def df(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return spark.sql(self.sql, **{t: load(spark, sf_dir, t) for t in self.tables})

    def text(self) -> str:
        return self.sql.format(**{t: t for t in self.tables})


def random_relation(nodes: int, average: int, reading: str = "nodes") -> View:
    """``nodes * average`` arcs between order and part numbers modulo ``nodes``: the cheapest distinct ones.

    With ``reading="tuples"`` the first number counts the arcs instead, over ``nodes / average`` nodes.
    """
    arcs = nodes * average if reading == "nodes" else nodes
    nodes = nodes if reading == "nodes" else nodes // average
    return View(
        f"""SELECT src, dst, CAST(1 AS BIGINT) AS w FROM (
        SELECT l_orderkey % {nodes} AS src, l_partkey % {nodes} AS dst, min(l_extendedprice) AS price FROM {{lineitem}}
        WHERE l_orderkey % {nodes} <> l_partkey % {nodes} GROUP BY l_orderkey % {nodes}, l_partkey % {nodes}) a
        ORDER BY price, src, dst LIMIT {arcs}""",
        ("lineitem",),
    )


RELATIONS = {"R50-1": (50, 1), "R100-1": (100, 1), "R200-1": (200, 1), "R25-2": (25, 2), "R50-2": (50, 2), "R100-2": (100, 2)}


def _consecutive(k: int) -> str:
    """Arcs from an order's customer to the customers of the next ``k`` orders."""
    return " UNION ALL ".join(
        f"SELECT a.o_custkey AS src, b.o_custkey AS dst, CAST(1 + floor(a.o_totalprice / 25000) AS BIGINT) AS w FROM {{orders}} a JOIN {{orders}} b ON b.o_orderkey = a.o_orderkey + {j} WHERE a.o_custkey <> b.o_custkey"
        for j in range(1, k + 1)
    )


def order_network(nodes: int | None, fragments: int, k: int, topology: tuple, borders: int = 6) -> View:
    """(frag, src, dst, w): all customers, or those below ``nodes``, at home in ``key % fragments + 1``.

    Arcs within a home stay there. Arcs between a parent and one of the first ``borders`` customers of a child
    fragment lie in the parent, which makes those customers the shared border.
    """
    hs, hd = f"(src % {fragments} + 1)", f"(dst % {fragments} + 1)"
    cross = " ".join(f"WHEN ({hs} = {p} AND {hd} = {c} AND dst < {borders * fragments}) OR ({hd} = {p} AND {hs} = {c} AND src < {borders * fragments}) THEN {p}" for p, c in topology)
    kept = f"WHERE src < {nodes} AND dst < {nodes} " if nodes else ""
    return View(
        f"""SELECT CAST(frag AS INT) AS frag, src, dst, w FROM (
        SELECT CASE WHEN {hs} = {hd} THEN {hs} {cross} END AS frag, src, dst, min(w) AS w FROM ({_consecutive(k)}) o
        {kept}GROUP BY src, dst) a WHERE frag IS NOT NULL""",
        ("orders",),
    )


CHAIN25 = tuple((f, f + 1) for f in range(1, 25))
#: name -> (view, starts, ends); those of the registered queries hold all customers
NETWORKS = {
    "net3b": (order_network(None, 3, 1, CHAIN3), (0, 6), (1490, 1499)),
    "net5": (order_network(None, 5, 1, CHAIN5), (0, 5), (139, 144)),
    "net5b": (order_network(None, 5, 1, CHAIN5), (0, 5), (1489, 1499)),
    "net8": (order_network(None, 8, 3, TREE8), (0, 16, 24, 32), (759, 775, 783, 799)),
    "net25": (order_network(None, 25, 6, CHAIN25, 4), (0, 25), (1474, 1499)),
    # of the published sizes, for timings
    "sized3": (order_network(90, 3, 1, CHAIN3), (0, 6), (71, 80)),
    "sized5": (order_network(150, 5, 1, CHAIN5), (0, 5), (139, 144)),
    "sized8": (order_network(8070, 8, 3, TREE8), (0, 16, 24, 32), (8007, 8031, 8039, 8047)),
}


def region_network(cyclic: bool = False, borders: int = 6) -> View:
    """Customers at home in their nation's region; a chain of five regions, or a ring.

    The ``borders`` lowest customers of a region are its border to the region before it; in the ring the next
    ``borders`` of the last region are its border to the first.
    """
    ring = f" WHEN (s.home = 0 AND d.home = 4 AND d.nth > {borders} AND d.nth <= {2 * borders}) OR (d.home = 0 AND s.home = 4 AND s.nth > {borders} AND s.nth <= {2 * borders}) THEN 0" if cyclic else ""
    return View(
        f"""WITH place AS (SELECT c_custkey AS node, n_regionkey AS home, row_number() OVER (PARTITION BY n_regionkey ORDER BY c_custkey) AS nth
        FROM {{customer}} JOIN {{nation}} ON n_nationkey = c_nationkey)
        SELECT CAST(frag AS INT) AS frag, src, dst, w FROM (SELECT CASE WHEN s.home = d.home THEN s.home
        WHEN d.home = s.home + 1 AND d.nth <= {borders} THEN s.home WHEN s.home = d.home + 1 AND s.nth <= {borders} THEN d.home{ring} END AS frag, src, dst, w
        FROM (SELECT src, dst, min(w) AS w FROM ({_consecutive(1)}) o GROUP BY src, dst) a JOIN place s ON s.node = src JOIN place d ON d.node = dst) f WHERE frag IS NOT NULL""",
        ("orders", "customer", "nation"),
    )


def nation_network() -> View:
    """Customers by nation: 25 fragments with whatever arcs cross, given to the lower nation."""
    return View(
        f"""SELECT CAST(least(s.c_nationkey, d.c_nationkey) AS INT) AS frag, src, dst, w
        FROM (SELECT src, dst, min(w) AS w FROM ({_consecutive(1)}) o GROUP BY src, dst) a JOIN {{customer}} s ON s.c_custkey = src JOIN {{customer}} d ON d.c_custkey = dst""",
        ("orders", "customer"),
    )


def part_assembly(fragments: int = 5, borders: int = 6) -> View:
    """(frag, src, dst, w): larger part to smaller part of adjacent lines of an order; a DAG.

    Parts fall in equal ranges of keys. Crossing arcs lead from the lowest keys of a range to the range before it.
    """
    low = f"""(SELECT node, home, row_number() OVER (PARTITION BY home ORDER BY node) AS nth FROM (
        SELECT p_partkey AS node, CAST(floor(p_partkey * {fragments} / m) AS INT) AS home FROM {{part}} CROSS JOIN (SELECT 1 + max(p_partkey) AS m FROM {{part}}) k) h)"""
    pairs = """SELECT greatest(a.l_partkey, b.l_partkey) AS src, least(a.l_partkey, b.l_partkey) AS dst, max(1 + CAST(a.l_quantity AS BIGINT) % 3) AS w
        FROM {lineitem} a JOIN {lineitem} b ON a.l_orderkey = b.l_orderkey AND b.l_linenumber = a.l_linenumber + 1 WHERE a.l_partkey <> b.l_partkey GROUP BY 1, 2"""
    return View(
        f"""SELECT CAST(frag AS INT) AS frag, src, dst, w FROM (SELECT CASE WHEN s.home = d.home THEN s.home WHEN s.home = d.home + 1 AND s.nth <= {borders} THEN d.home END AS frag, src, dst, w
        FROM ({pairs}) p JOIN {low} s ON s.node = src JOIN {low} d ON d.node = dst) f WHERE frag IS NOT NULL""",
        ("lineitem", "part"),
    )


LEVEL = 10**12


def trade_hierarchy() -> View:
    """(frag, src, dst, w): region, nation, customer, order, and a part's occurrence in a nation; a forest above parts.

    Fragment 0 holds region to nation, fragment nation + 1 what lies below a nation; they share the nation.
    """
    l1, l2, l3, l4 = (k * LEVEL for k in (1, 2, 3, 4))
    return View(
        f"""SELECT 0 AS frag, CAST(n_regionkey AS BIGINT) AS src, {l1} + n_nationkey AS dst, CAST(1 AS BIGINT) AS w FROM {{nation}}
        UNION ALL SELECT CAST(c_nationkey + 1 AS INT), {l1} + c_nationkey, {l2} + c_custkey, CAST(1 AS BIGINT) FROM {{customer}}
        UNION ALL SELECT CAST(c_nationkey + 1 AS INT), {l2} + c_custkey, {l3} + o_orderkey, CAST(1 AS BIGINT) FROM {{orders}} JOIN {{customer}} ON c_custkey = o_custkey
        UNION ALL SELECT CAST(c_nationkey + 1 AS INT), {l3} + o_orderkey, {l4} + CAST(c_nationkey AS BIGINT) * 1000000000 + l_partkey, CAST(sum(l_quantity) AS BIGINT)
        FROM {{lineitem}} JOIN {{orders}} ON o_orderkey = l_orderkey JOIN {{customer}} ON c_custkey = o_custkey GROUP BY c_nationkey, o_orderkey, l_partkey""",
        ("nation", "customer", "orders", "lineitem"),
    )


def conversation_chain() -> View:
    """Turn to next turn; a forest of paths. A node is ``conv * 1000 + turn``."""
    return View(
        "SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst, CAST(1 AS BIGINT) AS w FROM {conversations} a JOIN {conversations} b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1",
        ("conversations",),
    )


def supplier_parts() -> View:
    """(frag, src, dst, w) supplier to part, by the supplier's nation: dense, so that borders are as large as fragments."""
    return View(
        f"""SELECT CAST(s_nationkey AS INT) AS frag, {LEVEL} + l_suppkey AS src, l_partkey AS dst, CAST(count(*) AS BIGINT) AS w
        FROM {{lineitem}} JOIN {{supplier}} ON s_suppkey = l_suppkey GROUP BY s_nationkey, l_suppkey, l_partkey""",
        ("lineitem", "supplier"),
    )
