"""Point sets, query batches and road networks derived from the given tables.

Every fixture is one SQL text, worded for Spark or for DuckDB by a small dialect object, so both
engines build the same rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from fuzzyplace.sources.tables import load


@dataclass(frozen=True)
class Dialect:
    """The few expressions on which the two engines differ."""

    name: str

    @property
    def spark(self) -> bool:
        return self.name == "spark"

    def hx(self, s: str) -> str:
        """Integer value of the first 8 hexadecimal digits of an MD5."""
        return f"cast(conv(substring(md5({s}), 1, 8), 16, 10) as bigint)" if self.spark else f"('0x' || substr(md5({s}), 1, 8))::BIGINT"

    def days(self, ts: str) -> str:
        return f"datediff(cast({ts} as date), date'1995-01-01')" if self.spark else f"date_diff('day', DATE '1995-01-01', {ts}::DATE)"

    def s(self, e: str) -> str:
        return f"cast({e} as string)" if self.spark else f"cast({e} as varchar)"

    def series(self, n: str, alias: str) -> str:
        """A one-column relation of 0 .. n-1."""
        return f"(select id as {alias} from range({n}))" if self.spark else f"(select range as {alias} from range({n}))"

    def bytes(self, e: str) -> str:
        return f"octet_length({e})" if self.spark else f"strlen({e})"

    def idiv(self, a: str, b: str) -> str:
        return f"({a} div {b})" if self.spark else f"({a} // {b})"

    def words(self, e: str) -> str:
        """The runs of a to z, in order."""
        return f"regexp_extract_all({e}, '[a-z]+', 0)" if self.spark else f"regexp_extract_all({e}, '[a-z]+')"

    def longest(self, words: str) -> str:
        if self.spark:
            return f"array_max(transform({words}, w -> struct(length(w) as n, w as w))).w"
        return f"list_max(list_transform({words}, lambda w: {{'n': length(w), 'w': w}})).w"

    def array(self, items: list[str]) -> str:
        return f"array({', '.join(items)})" if self.spark else f"[{', '.join(items)}]"


SPARK, DUCK = Dialect("spark"), Dialect("duckdb")

#: A part's name for row i: parts are dealt by count.
_PART = "(select *, (select count(*) from part) as np from part)"


def box_orders(d: Dialect) -> str:
    return f"""select o_orderkey as pid, o_totalprice / 50 as x, cast(4 * {d.days("o_orderdate")} as double) as y,
        p_name || ' ' || lower(substr(p_type, 1, 4)) as txt
        from (select o.*, (select count(*) from part) as np from orders o) o join part on p_partkey = o_orderkey % np"""


def box_towns(d: Dialect) -> str:
    cell = lambda v, w: d.s(f"cast(floor({v} / {w}) as bigint)")
    word = f"""translate(substr(md5('county' || {cell("x", 2000)} || ',' || {cell("y", 2000)}), 1, 5) || ' ' ||
        substr(md5('town' || {cell("x", 500)} || ',' || {cell("y", 500)}), 1, 8), '0123456789abcdef', 'etaoinshrdlucmfw')"""
    at = f"cast({d.hx(''''tp' || ''' + d.s('pid'))} % 14 as int)"
    return f"""select pid, x, y, case when {d.hx("'tm' || " + d.s("pid"))} % 10 = 0 then substr(w, 1, cut_at) || substr(w, cut_at + 2) else w end as txt
        from (select pid, x, y, {word} as w, {at} as cut_at from (
            select o_orderkey as pid, o_totalprice / 50 as x, cast(4 * {d.days("o_orderdate")} as double) as y from orders))"""


def box_docs(d: Dialect) -> str:
    """Every document at a hashed place, by the longest word of its whole text (of equals, the last one in order)."""
    lower = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    return f"""select doc_id as pid, cast({d.hx("'dx' || " + d.s("doc_id"))} % 10000 as double) as x, cast({d.hx("'dy' || " + d.s("doc_id"))} % 10000 as double) as y,
        coalesce({d.longest(d.words(lower))}, '') as txt from documents"""


def box_regional(d: Dialect) -> str:
    off = lambda k: f"{d.hx(f'''{k!r} || ''' + d.s('o_orderkey'))} % 1600 - 800"
    return f"""select o_orderkey as pid, cast((n_nationkey % 5) * 2000 + 1000 + {off("gx")} as double) as x, cast({d.idiv("n_nationkey", "5")} * 2000 + 1000 + {off("gy")} as double) as y,
        lower(substr(r_name, 1, 4)) || ' ' || {d.s("n_nationkey")} || ' ' || p_name as txt
        from (select o.*, (select count(*) from part) as np from orders o) o join customer on c_custkey = o_custkey join nation on n_nationkey = c_nationkey
        join region on r_regionkey = n_regionkey join part on p_partkey = o_orderkey % np"""


def box_uniform(d: Dialect, dims: int) -> str:
    coords = d.array([f"cast({d.hx(f'''{f'u{j}:'!r} || ''' + d.s('p_partkey'))} % 10000 as double)" for j in range(1, dims + 1)])
    return f"select p_partkey as pid, {coords} as coords, p_name || ' ' || lower(substr(p_type, 1, 4)) as txt from part"


def box_clustered(d: Dialect, dims: int) -> str:
    item = lambda j: f"embedding[{j - 1 if d.spark else j}]"
    coords = d.array([f"cast(least(9999, greatest(0, {d.hx(f'''{f'c{j}:'!r} || ''' + d.s('label'))} % 8000 + 1000 + cast(floor(2000 * cast({item(j)} as double)) as bigint))) as double)" for j in range(1, dims + 1)])
    return f"""select vec_id as pid, {coords} as coords, p_name || ' ' || lower(substr(p_type, 1, 4)) as txt
        from (select e.*, (select count(*) from part) as np from embeddings e) e join part on p_partkey = vec_id % np"""


def box_lines(d: Dialect) -> str:
    return f"""select row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 as pid, l_extendedprice / 10.6 as x,
        cast(least(9999, 4 * {d.days("l_shipdate")}) as double) as y, p_name || ' ' || lower(substr(p_type, 1, 4)) as txt
        from (select l.*, (select count(*) from part) as np from lineitem l) l join part on p_partkey = l_orderkey % np"""


def box_multi(d: Dialect) -> str:
    collect = "sort_array(collect_set(p_name))" if d.spark else "list_sort(list_distinct(list(p_name)))"
    return f"""select o_orderkey as pid, max(o_totalprice) / 50 as x, cast(4 * {d.days("max(o_orderdate)")} as double) as y, {collect} as txts
        from orders join lineitem on l_orderkey = o_orderkey join part on p_partkey = l_partkey group by o_orderkey"""


def centers(d: Dialect, count: int = 100) -> str:
    """Random locations, one for each query."""
    n = lambda k: f"cast({d.hx(f'''{k!r} || ''' + d.s('qid'))} % 10000 as double)"
    return f"select cast(qid as int) as qid, {n('qx')} as cx, {n('qy')} as cy from {d.series(str(count), 'qid')}"


def box_queries(d: Dialect, points: str, theta: float = 0.03, tau: int = 2, count: int = 100) -> str:
    """Square boxes around random centers, the pattern being the nearest point's string."""
    half = repr(10_000 * theta**0.5 / 2)
    best = "min_by(txt, struct((x - cx) * (x - cx) + (y - cy) * (y - cy), pid))" if d.spark else "arg_min(txt, {'d': (x - cx) * (x - cx) + (y - cy) * (y - cy), 'p': pid})"
    return f"""select qid, cx - {half}D as x_lo, cx + {half}D as x_hi, cy - {half}D as y_lo, cy + {half}D as y_hi, {best} as pattern, {tau} as tau
        from ({points}) p cross join ({centers(d, count)}) c group by qid, cx, cy""".replace("D as", "::DOUBLE as" if not d.spark else "D as")


def nodes(d: Dialect) -> str:
    """A lattice over the customers."""
    return f"select c_custkey as id, c_custkey % w as col, {d.idiv('c_custkey', 'w')} as row from customer, (select cast(floor(sqrt(count(*))) as bigint) as w from customer)"


def edges(d: Dialect, every: int = 32) -> str:
    """Across every row, down the first column and one in ``every`` others; lengths from hashes."""
    n = lambda k: d.hx(f"{k!r} || {d.s('id')}")
    return f"""select n1, n2, len, row_number() over (order by n1, n2) - 1 as edge_no from (
        select id as n1, id + 1 as n2, 50 + {n("h")} % 101 as len from g where id % w <> w - 1 and id + 1 < total
        union all
        select id as n1, id + w as n2, 50 + {n("v")} % 101 as len from g where id + w < total and (id % w = 0 or {n("k")} % {every} = 0))""".replace(
        "from g", "from (select c_custkey as id, w, total from customer, (select cast(floor(sqrt(count(*))) as bigint) as w, count(*) as total from customer))"
    )


def road_points(d: Dialect, every: int = 32) -> str:
    n = lambda k: d.hx(f"{k!r} || {d.s('o_orderkey')}")
    return f"""select row_number() over (order by n1, n2, off, o_orderkey) - 1 as pid, n1, n2, len, off, txt from (
        select o_orderkey, n1, n2, len, {n("o")} % (len + 1) as off, p_name || ' ' || lower(substr(p_type, 1, 4)) as txt
        from (select o.*, (select count(*) from part) as np, (select count(*) from ({edges(d, every)})) as ne from orders o) o
        join ({edges(d, every)}) e on edge_no = {n("e")} % ne join part on p_partkey = o_orderkey % np)"""


def road_places(d: Dialect, every: int = 32, count: int = 100) -> str:
    """Random query locations on edges."""
    n = lambda k: d.hx(f"{k!r} || {d.s('qid')}")
    return f"""select cast(qid as int) as qid, n1, n2, len, {n("ro")} % (len + 1) as off
        from (select qid, (select count(*) from ({edges(d, every)})) as ne from {d.series(str(count), "qid")}) q join ({edges(d, every)}) e on edge_no = {n("re")} % ne"""


def road_seeds(d: Dialect, every: int = 32, m: int = 100) -> str:
    """m points by the order of their hashes, as (seed, n1, n2, len, off)."""
    key = d.hx(f"'seed' || {d.s('pid')}")
    return f"select pid as seed, n1, n2, len, off from ({road_points(d, every)}) order by {key}, pid limit {m}"


def build(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Run a fixture's Spark text on the tables of a directory."""
    names = [t for t in ("orders", "lineitem", "part", "customer", "nation", "region", "documents", "embeddings") if t in sql]
    for t in names:
        load(spark, sf_dir, t).createOrReplaceTempView(t)
    return spark.sql(sql)


BOX_SETS = {"box_towns": box_towns, "box_orders": box_orders, "box_docs": box_docs, "box_regional": box_regional, "box_lines": box_lines}
