"""The form register: a deterministic stand-in for a historical register, made from the order tables.

An object is a customer, a form is an order, and a snapshot at a date holds every form up to it. The newest form of
an object is ACTIVE, older ones are REMOVED. Damage of many kinds is put into forms by hashes of their keys, so
both engines (Spark and the DuckDB oracle) build the same rows from the same expressions.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed values of the fixture.
SNAPSHOTS = tuple(f"{y}-{m}-01" for y in range(1996, 2002) for m in ("01", "07"))
LATE_SNAPSHOT = "1998-01-01"
FIRST = "ADELE BAILEY CLARA DEBRA ELEANOR FIONA GRACE HANNAH IRENE JOSEPHINE KIMBERLY LOUISE MARTIN NATHAN OLIVER PATRICK QUENTIN ROBERT SAMUEL THOMAS ULRICH VICTOR WALTER XAVIER".split()
MIDDLE = "ANN BETH CORA DAWN ELIZABETH FAYE GAIL HOPE IVY JEAN KATE LYNN MAE NELL OPAL PEARL ROSE SUE TESS UMA VERA WREN YORK ZANE".split()
LAST = "ABBOTT BRAGG CLARKSON DICKSON ELLISON FIELDS GIBBONS HOLLOWAY INGRAM JACOBSON KELLER LAWSON MITCHELL NORWOOD OAKLEY PETERSON QUIGLEY RICHARDS STEVENS THORNTON UNDERHILL VALENTINE WILLIAMS YARBOROUGH".split()
PLACE = ("NORTH PROVINCE", "SOUTH PROVINCE", "EAST PROVINCE", "WEST PROVINCE", "LAKESHORE", "HIGHLAND", "RIVERSIDE", "COAST")
STREET = "OAK ELM PINE MAPLE CEDAR BIRCH WILLOW ASPEN LAUREL HOLLY CHERRY WALNUT".split()


@dataclass(frozen=True)
class AttributeCatalog:
    """The attribute families, and which attributes are dates or change with time."""

    person: tuple[str, ...]
    district: tuple[str, ...]
    election: tuple[str, ...]
    meta: tuple[str, ...]
    dates: tuple[str, ...]
    time_related: tuple[str, ...]

    def relevant(self, person_only: bool = False) -> list[str]:
        """Attributes of the fingerprint: no dates, no time-related values, no meta data."""
        names = self.person if person_only else self.person + self.district + self.election
        return [n for n in names if n not in self.dates + self.time_related]

    def structs(self):
        """One struct per family."""
        return [F.struct(*getattr(self, f)).alias(f) for f in ("person", "district", "election", "meta")]


CATALOG = AttributeCatalog(
    person=("first_name", "midl_name", "last_name", "sex", "age", "birth_place", "street"),
    district=("region", "nation", "house_district", "school", "water", "fire"),
    election=("status", "registr_dt", "party", "priority"),
    meta=("snapshot_dt", "load_dt"),
    dates=("snapshot_dt", "load_dt", "registr_dt"),
    time_related=("age",),
)
ORDER_ATTRIBUTES = ("c_name", "c_mktsegment", "c_nationkey", "o_orderpriority", "o_orderstatus", "status", "o_orderkey")


def _hash(key: str, salt: str, duck: bool) -> str:
    if duck:
        return f"('0x' || substr(md5({key}::VARCHAR || '|{salt}'), 1, 8))::BIGINT"
    return f"cast(conv(substr(md5(cast({key} as string) || '|{salt}'), 1, 8), 16, 10) as bigint)"


def _pick(pool, key: str, salt: str, duck: bool) -> str:
    items = ", ".join(f"'{x}'" for x in pool)
    at = f"{_hash(key, salt, duck)} % {len(pool)}"
    return f"([{items}])[{at} + 1]" if duck else f"array({items})[cast({at} as int)]"


def _form_steps(duck: bool) -> list[dict[str, str]]:
    """Successive projections from joined order rows to damaged forms; each keeps the columns before it."""

    def h(key: str, salt: str) -> str:
        return _hash(key, salt, duck)

    def pick(pool, key: str, salt: str) -> str:
        return _pick(pool, key, salt, duck)

    true = {
        "e": f"{h('o', 'err')} % 100",
        "e2": f"{h('o', 'err2')} % 100",
        "p": h("o", "pos"),
        "first0": pick(FIRST, "c", "first"),
        "midl0": pick(MIDDLE, "c", "midl"),
        "last0": f"CASE WHEN {h('c', 'rename')} % 10 = 0 AND odate >= DATE '1998-07-01' THEN {pick(LAST, 'c', 'last2')} ELSE {pick(LAST, 'c', 'last')} END",
        "sex0": f"CASE WHEN {h('c', 'first')} % 24 < 12 THEN 'FEMALE' ELSE 'MALE' END",
        "yob0": f"1925 + {h('c', 'yob')} % 60",
        "place0": pick(PLACE, "c", "place"),
        "number0": f"CASE WHEN {h('o', 'err2')} % 100 < 9 THEN 1 + {h('o', 'hn')} % 200 ELSE 1 + {h('c', 'hn')} % 200 END",
        "street0": f"CASE WHEN {h('o', 'err2')} % 100 < 9 THEN {pick(STREET, 'o', 'st')} ELSE {pick(STREET, 'c', 'st')} END",
    }
    moved = {"last1": f"CASE WHEN e2 BETWEEN 6 AND 8 THEN {pick(LAST, 'o', 'married')} ELSE last0 END", "place1": "CASE WHEN e2 BETWEEN 6 AND 13 THEN NULL ELSE place0 END"}
    number = "number0::VARCHAR" if duck else "cast(number0 as string)"
    damaged = {
        "first_name": "CASE WHEN e <= 1 THEN substr(first0, 1, cast(1 + p % (length(first0) - 1) as int)) || 'X' || substr(first0, cast(2 + p % (length(first0) - 1) as int)) "
        "WHEN e = 21 THEN first0 || ' ' || midl0 WHEN e = 23 AND p % 2 = 0 THEN first0 || ' LEE' WHEN e = 24 THEN replace(first0, 'C', 'K') WHEN e = 27 THEN last1 "
        f"WHEN e = 28 THEN {pick(FIRST, 'o', 'of')} ELSE first0 END",
        "midl_name": "CASE WHEN e BETWEEN 5 AND 7 THEN substr(midl0, 1, 1) || '.' WHEN e BETWEEN 8 AND 11 THEN substr(midl0, 1, 1) WHEN e BETWEEN 12 AND 17 OR e = 21 THEN NULL "
        "WHEN e = 22 THEN midl0 || ' ' || last1 WHEN e = 23 AND p % 2 = 1 THEN 'LEE ' || midl0 ELSE midl0 END",
        "last_name": "CASE WHEN e BETWEEN 2 AND 3 THEN substr(last1, 1, 1) || substr(last1, 3, 1) || substr(last1, 2, 1) || substr(last1, 4) WHEN e = 19 THEN translate(last1, 'OIE', '013') "
        "WHEN e = 20 THEN substr(last1, 1, 2) || '-' || substr(last1, 3) WHEN e = 22 THEN NULL WHEN e = 25 THEN 'VAN ' || last1 WHEN e = 27 THEN first0 "
        f"WHEN e = 28 THEN {pick(LAST, 'o', 'ol')} ELSE last1 END",
        "sex": f"CASE WHEN e = 29 THEN 'U' WHEN e = 28 THEN CASE WHEN {h('o', 'of')} % 24 < 12 THEN 'FEMALE' ELSE 'MALE' END ELSE sex0 END",
        "yob": "CASE WHEN e = 28 THEN yob0 - 25 WHEN e = 30 THEN yob0 - 3 WHEN e = 31 THEN 1850 ELSE yob0 END",
        "birth_place": "place1",
        "street": f"CASE WHEN e = 33 THEN '  ' || {number} || ' ' || street0 || ' ST ' WHEN e = 26 THEN 'ST ' || street0 || ' ' || {number} ELSE {number} || ' ' || street0 || ' ST' END",
        "school": "CASE WHEN c % 5 = 0 THEN n_name || ' SCHOOL' END",
        "water": "CASE WHEN c % 5 = 0 THEN r_name || ' WATER' END",
        "fire": "CASE WHEN c % 5 = 0 THEN n_name || ' FIRE' END",
    }
    return [true, moved, damaged]


_AT_SNAPSHOT = {
    "object_id": "c",
    "snapshot_dt": "snapshot_dt",
    "load_dt": "load_dt",
    "first_name": "first_name",
    "midl_name": "midl_name",
    "last_name": "last_name",
    "sex": "sex",
    "age": "cast(year(snapshot_dt) - yob as int)",
    "birth_place": "birth_place",
    "street": "street",
    "region": "r_name",
    "nation": "n_name",
    "house_district": "CASE WHEN snapshot_dt < DATE '1999-01-01' THEN n_name || ' HOUSE' ELSE 'HOUSE DISTRICT ' || n_name END",
    "school": "school",
    "water": "water",
    "fire": "fire",
    "status": "CASE WHEN next_dt IS NULL OR next_dt > snapshot_dt THEN 'ACTIVE' ELSE 'REMOVED' END",
    "registr_dt": "odate",
    "party": "c_mktsegment",
    "priority": "o_orderpriority",
}


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders with their customers, one row per form; dimension tables of fixed size (25 and 5 rows) are broadcast.

    Customers grow with the data and are merged with the orders, which the window has dealt and sorted by customer anyway.
    """
    orders = read(spark, sf_dir, "orders").selectExpr("o_custkey as c", "o_orderkey as o", "cast(o_orderdate as date) as odate", "o_orderstatus", "o_orderpriority", "lead(cast(o_orderdate as date)) over (partition by o_custkey order by o_orderdate, o_orderkey) as next_dt")
    customer = read(spark, sf_dir, "customer").selectExpr("c_custkey as c", "c_name", "c_nationkey", "c_mktsegment")
    nation = read(spark, sf_dir, "nation").join(F.broadcast(read(spark, sf_dir, "region")), F.expr("n_regionkey = r_regionkey")).select("n_nationkey", "n_name", "r_name")
    return orders.join(customer.hint("merge"), "c").join(F.broadcast(nation), F.expr("c_nationkey = n_nationkey"))


def _at_snapshots(forms: DataFrame) -> DataFrame:
    """Each form once per snapshot from its date on, by a generator instead of a range join."""
    dates = ", ".join(f"DATE '{d}'" for d in SNAPSHOTS)
    return forms.withColumn("snapshot_dt", F.expr(f"explode(filter(array({dates}), d -> d >= odate))")).withColumn("load_dt", F.expr("date_add(snapshot_dt, 7)"))


def form_register(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The register with injected damage: one row per form and snapshot."""
    forms = _forms(spark, sf_dir)
    for step in _form_steps(False):
        forms = forms.selectExpr("*", *(f"{e} as {n}" for n, e in step.items()))
    return _at_snapshots(forms).selectExpr(*(f"{e} as {n}" for n, e in _AT_SNAPSHOT.items()))


def order_register(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The register with real columns only."""
    return _at_snapshots(_forms(spark, sf_dir)).selectExpr("c as object_id", "snapshot_dt", "c_name", "c_mktsegment", "c_nationkey", "o_orderpriority", "o_orderstatus", f"{_AT_SNAPSHOT['status']} as status", "o as o_orderkey")


def form_register_sql() -> str:
    """``reg`` as DuckDB CTEs."""
    out = ["""forms0 AS (SELECT o_custkey AS c, o_orderkey AS o, o_orderdate::DATE AS odate, o_orderstatus, o_orderpriority, c_name, c_nationkey, c_mktsegment, n_name, r_name,
      lead(o_orderdate::DATE) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS next_dt
      FROM orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey)"""]
    for i, step in enumerate(_form_steps(True)):
        out.append(f"forms{i + 1} AS (SELECT *, {', '.join(f'{e} AS {n}' for n, e in step.items())} FROM forms{i})")
    snaps = ", ".join(f"(DATE '{d}')" for d in SNAPSHOTS)
    out.append(f"snaps AS (SELECT d AS snapshot_dt, (d + INTERVAL 7 DAY)::DATE AS load_dt FROM (VALUES {snaps}) AS v(d))")
    out.append(f"reg AS (SELECT {', '.join(f'{e} AS {n}' for n, e in _AT_SNAPSHOT.items())} FROM forms3 JOIN snaps ON odate <= snapshot_dt)")
    return ",\n".join(out)


def order_register_sql() -> str:
    snaps = ", ".join(f"(DATE '{d}')" for d in SNAPSHOTS)
    return f"""forms0 AS (SELECT o_custkey AS c, o_orderkey AS o, o_orderdate::DATE AS odate, o_orderstatus, o_orderpriority, c_name, c_nationkey, c_mktsegment,
      lead(o_orderdate::DATE) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS next_dt FROM orders JOIN customer ON c_custkey = o_custkey),
    ord AS (SELECT c AS object_id, snapshot_dt, c_name, c_mktsegment, c_nationkey, o_orderpriority, o_orderstatus,
      {_AT_SNAPSHOT['status']} AS status, o AS o_orderkey FROM forms0 JOIN (VALUES {snaps}) AS s(snapshot_dt) ON odate <= snapshot_dt)"""


def worked_sql(duck: bool, customer: str) -> str:
    """CTE steps up to ``w``: for every customer the two worked clusters, a sound one (S) of a person whose middle name is misspelt and then
    in the place of the last name, and an unsound one (U) of two persons with one middle name. No birth places are known."""

    def person(key: str, tail: str) -> str:
        sex = f"CASE WHEN {_hash(key, 'first', duck)} % 24 < 12 THEN 'FEMALE' ELSE 'MALE' END"
        return f"{_pick(LAST, key, 'last', duck)} AS l{tail}, {_pick(FIRST, key, 'first', duck)} AS f{tail}, {_pick(MIDDLE, key, 'midl', duck)} AS m{tail}, {sex} AS s{tail}, 1925 + {_hash(key, 'yob', duck)} % 60 AS y{tail}"

    def record(kind: str, no: int, *values: str) -> str:
        names = ("last_name", "first_name", "midl_name", "sex", "birth_year")
        return f"SELECT concat('{kind}', c) AS object_id, {no} AS rec_no, {', '.join(f'{v} AS {n}' for v, n in zip(values, names, strict=True))}, CAST(NULL AS STRING) AS birth_place FROM persons"

    records = [
        record("S", 1, "l0", "f0", "m0", "s0", "y0"),
        record("S", 2, "l0", "f0", "concat(substr(m0, 1, length(m0) - 1), 'X')", "s0", "y0"),
        record("S", 3, "m0", "f0", "'ANN'", "s0", "y0"),
        record("U", 1, "l0", "f0", "m0", "s0", "y0"),
        record("U", 2, "l1", "f1", "m0", "s1", "y1"),
    ]
    return f"""keyed AS (SELECT c_custkey AS c, c_custkey + 1 AS d FROM {customer}), persons AS (SELECT c, {person('c', '0')}, {person('d', '1')} FROM keyed),
w AS ({' UNION ALL '.join(records)})"""


def worked_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.sql(f"WITH {worked_sql(False, '{customer}')} SELECT * FROM w", customer=read(spark, sf_dir, "customer"))


def event_register(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events as snapshots of users by day."""
    return read(spark, sf_dir, "events").selectExpr("user_id as object_id", "cast(ts as date) as snapshot_dt", "event_type", "value", "get_json_object(props, '$.k') as k")


EVENT_SQL = "evt AS (SELECT user_id AS object_id, ts::DATE AS snapshot_dt, event_type, value, props->>'$.k' AS k FROM events)"


def lineitem_clusters(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unrelated rows under one id: deliberately unsound clusters."""
    return read(spark, sf_dir, "lineitem").selectExpr("l_orderkey * 10 + l_linenumber as object_id", "l_partkey", "l_suppkey", "l_quantity", "l_returnflag", "l_linestatus", "cast(l_shipdate as date) as shipdate")


LINEITEM_SQL = "lin AS (SELECT l_orderkey * 10 + l_linenumber AS object_id, l_partkey, l_suppkey, l_quantity, l_returnflag, l_linestatus, l_shipdate::DATE AS shipdate FROM lineitem)"


def canonical_url(url):
    """Lower-cased url without scheme, www, query, fragment, .html and trailing slash."""
    bare = F.regexp_replace(F.regexp_replace(F.lower(url), r"^[a-z]+://(www\.)?", ""), r"[?#].*$", "")
    return F.regexp_replace(F.regexp_replace(bare, r"/$", ""), r"\.html$", "")


def page_register(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by canonical url with title, first heading and language: nearly all singletons."""
    return read(spark, sf_dir, "pages").select(
        canonical_url(F.col("url")).alias("object_id"),
        "page_id",
        "url",
        F.regexp_extract("html", r"<title>([^<]*)", 1).alias("title"),
        F.regexp_extract("html", r"<h1>([^<]*)", 1).alias("h1"),
        F.regexp_extract("html", r'<html lang="([a-z]+)"', 1).alias("lang"),
    )


PAGE_SQL = r"""pag AS (SELECT regexp_replace(regexp_replace(regexp_replace(regexp_replace(lower(url), '^[a-z]+://(www\.)?', ''), '[?#].*$', ''), '/$', ''), '\.html$', '') AS object_id, page_id, url,
  regexp_extract(html, '<title>([^<]*)', 1) AS title, regexp_extract(html, '<h1>([^<]*)', 1) AS h1, regexp_extract(html, '<html lang="([a-z]+)"', 1) AS lang FROM pages)"""
