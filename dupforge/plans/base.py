"""Registration of queries, the shared carriers, and the SQL prefixes of their oracles."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dupforge.functions.values import with_birth_year
from dupforge.operators import dedup as D
from dupforge.operators import scores as P
from dupforge.sources import register as R

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

ALL = R.CATALOG.relevant()
PERSON = R.CATALOG.relevant(person_only=True)
REGIMES = D.regimes(ALL, PERSON, [c for c in (*R.CATALOG.person, *R.CATALOG.district, *R.CATALOG.election, *R.CATALOG.meta)])
ORDER_REGIMES = {
    "none": D.Regime("none", None),
    "exact": D.Regime("exact", R.ORDER_ATTRIBUTES),
    "trimmed": D.Regime("trimmed", tuple(a for a in R.ORDER_ATTRIBUTES if a != "o_orderkey"), True),
    "person": D.Regime("person", ("c_name", "c_mktsegment", "c_nationkey", "o_orderpriority"), True),
}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    """Registers a query and, where SQL can express it, the DuckDB statement that checks it."""

    def register(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return register


def add(name: str, f: Query, sql: str | None = None) -> None:
    query(name, sql)(f)


# --- carriers -------------------------------------------------------------------------------------------------------


def reg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return R.form_register(spark, sf_dir)


def person_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Records of the person regime with ordinals and derived birth years; values trimmed."""
    rows = R.form_register(spark, sf_dir).select("object_id", "snapshot_dt", *PERSON, "age")
    records = D.assign_rec_no(D.dedup(rows, REGIMES["person"]))
    trimmed = records.select(*(F.trim(c).alias(c) if c in PERSON else F.col(c) for c in records.columns))
    return with_birth_year(trimmed, "first_snapshot")


def person_pairs(records: DataFrame) -> DataFrame:
    return P.cluster_pairs(records, [*PERSON, "birth_year"])


# --- the same in DuckDB ---------------------------------------------------------------------------------------------


def sql_hash(attributes, trim: bool) -> str:
    values = ", ".join(f"coalesce({f'trim({a}::VARCHAR)' if trim else f'{a}::VARCHAR'}, chr(1))" for a in attributes)
    return f"md5(concat_ws(chr(31), {values}))"


REG = "WITH " + R.form_register_sql()
ORD = "WITH " + R.order_register_sql()
EVT = "WITH " + R.EVENT_SQL
_KEPT = ", ".join(f"trim(f.{c}) AS {c}" for c in PERSON)
PREC = f"""{REG},
prec AS (SELECT object_id, rec_hash, f.snapshot_dt AS first_snapshot, {_KEPT}, f.age AS age, snapshots,
  row_number() OVER (PARTITION BY object_id ORDER BY f.snapshot_dt, rec_hash) AS rec_no, year(f.snapshot_dt) - f.age AS birth_year
  FROM (SELECT object_id, rec_hash, min({{'snapshot_dt': snapshot_dt, {', '.join(f"'{c}': {c}" for c in (*PERSON, 'age'))}}}) AS f, list_sort(list(DISTINCT snapshot_dt)) AS snapshots
        FROM (SELECT *, {sql_hash(PERSON, True)} AS rec_hash FROM reg) GROUP BY object_id, rec_hash))"""
_SIDES = ", ".join(f"{s}.{c} AS {s}_{c}" for s in "ab" for c in (*PERSON, "birth_year"))
PAIRS = f"{PREC},\npp AS (SELECT a.object_id, a.rec_no AS i, b.rec_no AS j, {_SIDES} FROM prec a JOIN prec b ON a.object_id = b.object_id AND b.rec_no < a.rec_no)"


def sql_missing(c: str) -> str:
    return f"({c} IS NULL OR lower(trim({c})) IN ('', '-', '?', 'unknown', 'none', 'null', 'n/a'))"


def sql_edl(a: str, b: str) -> str:
    x, y = f"coalesce(trim({a}), '')", f"coalesce(trim({b}), '')"
    return f"(CASE WHEN {sql_missing(a)} OR {sql_missing(b)} OR starts_with({x}, {y}) OR starts_with({y}, {x}) THEN 1.0::DOUBLE ELSE 1 - damerau_levenshtein({x}, {y})::DOUBLE / greatest(length({x}), length({y})) END)"


def _sim_name_sql() -> str:
    from itertools import permutations

    names = ("first_name", "midl_name", "last_name")
    return "greatest(" + ", ".join("(" + " + ".join(f"s_{names[i]}_{names[j]}" for i, j in enumerate(p)) + ") / 3" for p in permutations(range(3))) + ")"


_NINE = ", ".join(f"{sql_edl(f'a_{x}', f'b_{y}')} AS s_{x}_{y}" for x in ("first_name", "midl_name", "last_name") for y in ("first_name", "midl_name", "last_name"))
PLAUS = f"""{PAIRS},
nine AS (SELECT *, {_NINE} FROM pp),
plaus AS (SELECT object_id, i, j, {_sim_name_sql()} AS sim_name,
  CASE WHEN NOT {sql_missing('a_sex')} AND NOT {sql_missing('b_sex')} AND a_sex <> 'U' AND b_sex <> 'U' AND a_sex <> b_sex THEN 0.0::DOUBLE ELSE 1.0::DOUBLE END AS sim_sex,
  coalesce(greatest(0.0::DOUBLE, least(1.0::DOUBLE, 1 - (abs(a_birth_year - b_birth_year) - 1)::DOUBLE / 10)), 1.0::DOUBLE) AS sim_yob,
  {sql_edl('a_birth_place', 'b_birth_place')} AS sim_place FROM nine),
plausible AS (SELECT *, sim_name * 0.55::DOUBLE + (sim_sex + sim_yob + sim_place) * 0.15::DOUBLE AS plausibility FROM plaus)"""


def _dl(a: str, b: str) -> str:
    return f"(CASE WHEN {a} = {b} THEN 1.0::DOUBLE ELSE 1 - damerau_levenshtein({a}, {b})::DOUBLE / greatest(length({a}), length({b})) END)"


def _me(a: str, b: str) -> str:
    return f"list_avg(list_transform(string_split({a}, ' '), lambda x: list_max(list_transform(string_split({b}, ' '), lambda y: {_dl('x', 'y')}))))"


def sql_sim4(a: str, b: str) -> str:
    """Upper-case values without double blanks: both cases give the same number."""
    return f"(CASE WHEN {a} = {b} THEN 1.0::DOUBLE ELSE ({_dl(a, b)} + ({_me(a, b)} + {_me(b, a)}) / 2) / 2 END)"


def sql_jaccard3(a: str, b: str) -> str:
    def grams(c: str) -> str:
        return f"(CASE WHEN length({c}) < 3 THEN [{c}] ELSE list_distinct(list_transform(range(1, length({c}) - 1), lambda g: substr({c}, g, 3))) END)"

    both = f"len(list_intersect({grams(a)}, {grams(b)}))"
    return f"(CASE WHEN {a} = {b} THEN 1.0::DOUBLE ELSE {both}::DOUBLE / (len({grams(a)}) + len({grams(b)}) - {both}) END)"


def sql_jw(a: str, b: str) -> str:
    return f"jaro_winkler_similarity({a}, {b})"


SQL_MEASURES = {"me_lev": sql_sim4, "jaccard3": sql_jaccard3, "jaro_winkler": sql_jw}


def sql_attr_sim(a: str, b: str, measure: str) -> str:
    x, y = f"trim({a})", f"trim({b})"
    return f"(CASE WHEN {sql_missing(a)} AND {sql_missing(b)} THEN 1.0::DOUBLE WHEN {sql_missing(a)} OR {sql_missing(b)} THEN 0.0::DOUBLE ELSE {SQL_MEASURES[measure](x, y)} END)"


def sql_weights(source: str, attributes, where: str = "TRUE") -> str:
    long = " UNION ALL ".join(f"SELECT '{a}' AS attr, {a}::VARCHAR AS v FROM {source} WHERE {where}" for a in attributes)
    return f"(SELECT attr, entropy, entropy / sum(entropy) OVER () AS weight FROM (SELECT attr, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS entropy FROM (SELECT attr, v, count(*)::DOUBLE AS n FROM ({long}) WHERE NOT {sql_missing('v')} GROUP BY attr, v) GROUP BY attr))"


_HET = " + ".join(f"(SELECT weight FROM w WHERE attr = '{a}') * (1 - {sql_attr_sim(f'a_{a}', f'b_{a}', 'me_lev')})" for a in PERSON)
HET = f"{PAIRS},\nw AS (SELECT * FROM {sql_weights('prec', PERSON, 'rec_no = 1')}),\nhet AS (SELECT object_id, i, j, {_HET} AS het FROM pp)"
