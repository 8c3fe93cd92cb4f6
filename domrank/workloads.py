"""Object mappings on the given tables, with the same mapping in DuckDB SQL for oracles."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import model, pyramid


@dataclass(frozen=True)
class Mapping:
    """Objects of one table: identifier, attributes and condition in Spark and in DuckDB SQL."""

    table: str
    key: str
    attrs: tuple[str, ...]
    q: tuple[float, ...]
    duck: tuple[str, ...] | None = None
    where: str = "true"
    weight: str | None = None
    k: int = 5
    duck_key: str | None = None


_K = "cast(get_json_object(props, '$.k') as double)"
_KD = "CAST(json_extract(props, '$.k') AS DOUBLE)"
_SEC = "cast(hour(ts) * 3600 + minute(ts) * 60 + second(ts) as double) / 864"
_DAYS, _DAYSD = "datediff(o_orderdate, date'1995-01-01')", "datediff('day', DATE '1995-01-01', o_orderdate)"
_SHIP, _SHIPD = "datediff(l_shipdate, date'1995-01-01')", "datediff('day', DATE '1995-01-01', l_shipdate)"
_LI5 = ("l_quantity", "l_extendedprice", "l_discount", "l_tax", _SHIP)
_LI5D = (*_LI5[:4], _SHIPD)

MAPPINGS: dict[str, Mapping] = {
    "edt_users_d2": Mapping("events", "user_id", ("value", _K), (35, 50), ("value", _KD)),
    "edt_users_d3": Mapping("events", "user_id", ("value", _K, _SEC), (35, 50, 50), ("value", _KD, _SEC)),
    "edt_user_days_d3": Mapping("events", "concat(cast(user_id as string), '/', cast(dayofyear(ts) as string))", ("value", _K, _SEC), (35, 50, 50), ("value", _KD, _SEC), duck_key="CAST(user_id AS VARCHAR) || '/' || CAST(dayofyear(ts) AS VARCHAR)"),
    "edt_customers_d2": Mapping("orders", "o_custkey", ("o_totalprice", _DAYS), (250000, 1200), ("o_totalprice", _DAYSD)),
    "edt_brands_d2": Mapping("part", "p_brand", ("p_size", "p_retailprice"), (25, 950)),
    "edt_nations_d1": Mapping("supplier", "s_nationkey", ("s_acctbal",), (5000,)),
    "edt_customer_nations_d1": Mapping("customer", "c_nationkey", ("c_acctbal",), (5000,)),
    "edt_suppliers_d3": Mapping("lineitem", "l_suppkey", _LI5[:3], (25, 50000, 0.05)),
    "edt_orders96_d3": Mapping("lineitem", "l_orderkey", _LI5[:3], (25, 50000, 0.05), where="year(l_shipdate) = 1996"),
    "edt_parts_d5": Mapping("lineitem", "l_partkey", _LI5, (25, 50000, 0.05, 0.04, 600), _LI5D),
    "edt_weighted": Mapping("lineitem", "l_suppkey", ("l_extendedprice", "l_discount"), (50000, 0.05), weight="l_quantity"),
    "edt_embeddings_d3": Mapping("embeddings", "label", tuple(f"element_at(embedding, {i})" for i in (1, 2, 3)), (0, 0, 0), tuple(f"embedding[{i}]" for i in (1, 2, 3))),
    "edt_sources_d2": Mapping("documents", "source", ("n_chars", "size(split(text, ' '))"), (2000, 300), ("n_chars", "len(string_split(text, ' '))")),
}

def instances(spark: SparkSession, sf_dir: str, m: Mapping) -> DataFrame:
    """The mapping's instance table."""
    df = spark.read.parquet(f"{sf_dir}/{m.table}.parquet").where(m.where)
    return model.uncertain(df, F.expr(m.key), [F.expr(a).cast("double") for a in m.attrs], F.expr(m.weight) if m.weight else None)


def query_frame(spark: SparkSession, points: list[tuple[float, ...]]) -> DataFrame:
    """Query points as a DataFrame; their identifiers count from 0."""
    d = len(points[0])
    return spark.createDataFrame([(i, *map(float, p)) for i, p in enumerate(points)], f"query_id int, {', '.join(f'q{i} double' for i in range(1, d + 1))}")


def instances_sql(m: Mapping) -> str:
    """The same instance table in DuckDB SQL (without instance numbers)."""
    attrs = ", ".join(f"CAST({a} AS DOUBLE) AS a{i}" for i, a in enumerate(m.duck or m.attrs, 1))
    w = f"CAST({m.weight} AS DOUBLE)" if m.weight else "1.0::DOUBLE"
    ok = " AND ".join(f"a{i} IS NOT NULL" for i in range(1, len(m.attrs) + 1))
    names = ", ".join(f"a{i}" for i in range(1, len(m.attrs) + 1))
    return f"SELECT object_id, {names}, w / sum(w) OVER (PARTITION BY object_id) AS p FROM (SELECT {m.duck_key or m.key} AS object_id, {attrs}, {w} AS w FROM {m.table} WHERE {m.where}) WHERE object_id IS NOT NULL AND {ok}"


def values_sql(points: list[tuple[float, ...]], weights: list[tuple[int, float]] | None = None) -> str:
    """Query points as a VALUES list: query_id, q1..qd and a weight."""
    rows = ", ".join(f"({w[0] if weights else i}, {', '.join(f'{float(x)!r}::DOUBLE' for x in p)}, {(w[1] if weights else 1.0)!r}::DOUBLE)" for i, p in enumerate(points) for w in [weights[i] if weights else (i, 1.0)])
    return f"(VALUES {rows}) AS q(query_id, {', '.join(f'q{i}' for i in range(1, len(points[0]) + 1))}, w)"


def dominance_sql(d: int, x: str = "t", y: str = "s", n: str = "y") -> str:
    return " AND ".join(f"{x}.{n}{i} <= {y}.{n}{i}" for i in range(1, d + 1)) + " AND (" + " OR ".join(f"{x}.{n}{i} < {y}.{n}{i}" for i in range(1, d + 1)) + ")"


def scores_sql(inst: str, d: int, values: str) -> str:
    """Common table expressions up to ``scored(query_id, object_id, score)``."""
    ys = ", ".join(f"abs(a{i} - q{i}) AS y{i}" for i in range(1, d + 1))
    return f"""WITH inst AS ({inst}),
y AS (SELECT query_id, row_number() OVER () AS rid, object_id, p, w, {ys}, {', '.join(f'q{i}' for i in range(1, d + 1))} FROM inst, {values}),
pairs AS (SELECT t.query_id, t.object_id, sum(t.p * s.p * t.w) AS s FROM y t JOIN y s ON t.query_id = s.query_id
  AND {' AND '.join(f't.q{i} = s.q{i}' for i in range(1, d + 1))} AND t.object_id <> s.object_id AND {dominance_sql(d)} GROUP BY 1, 2),
scored AS (SELECT o.query_id, o.object_id, coalesce(s, 0) AS score FROM (SELECT DISTINCT query_id, object_id FROM y) o
  LEFT JOIN pairs USING (query_id, object_id))"""


def topk_sql(inst: str, d: int, values: str, k: int) -> str:
    """The k best objects of each query."""
    return f"""{scores_sql(inst, d, values)},
ranked AS (SELECT query_id, object_id, round(score, 6) AS score, CAST(row_number() OVER (PARTITION BY query_id ORDER BY round(score, 6) DESC, object_id) AS INTEGER) AS rank FROM scored)
SELECT query_id, rank, object_id, score FROM ranked WHERE rank <= {k}"""


_INDEXES: dict[tuple, pyramid.Index] = {}


def files_of(df: DataFrame) -> int:
    """A number that changes when a file behind ``df`` does: of the paths, sizes and times of its files."""
    meta = df.select("_metadata.file_path", "_metadata.file_size", "_metadata.file_modification_time").distinct()
    return meta.agg(F.sum(F.xxhash64("file_path", "file_size", "file_modification_time").cast("decimal(38,0)"))).first()[0] or 0


def index_of(spark: SparkSession, sf_dir: str, name: str, table: str, make, **how) -> pyramid.Index:
    """The stored index of a workload on ``table``, built once for each state of the table's files."""
    key = (spark.sparkContext.applicationId, files_of(spark.read.parquet(f"{sf_dir}/{table}.parquet")), name, *sorted(how.items()))
    if key not in _INDEXES:
        _INDEXES[key] = pyramid.build(make(), **how)  # which reads its instances once
    return _INDEXES[key]


def mapped_index(spark: SparkSession, sf_dir: str, name: str, **how) -> pyramid.Index:
    m = MAPPINGS[name]
    return index_of(spark, sf_dir, name, m.table, lambda: instances(spark, sf_dir, m), **how)
