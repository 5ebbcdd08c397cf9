"""Relations over the stored tables, each one query text that Spark and the oracle both read, and their binding to atoms.

A relation is a set: rows are distinct and rows with a null are left out. Its columns are bound to variables by position.
"""

from __future__ import annotations

import gc
import re
from collections.abc import Iterable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..query import JoinQuery


def _pairs(table: str, a: str, b: str, where: str = "") -> str:
    return f"SELECT {a} AS c0, {b} AS c1 FROM {{{table}}}{' WHERE ' + where if where else ''}"


def _node(v: str) -> str:
    return f"CASE WHEN {v} % 5 < 2 THEN 0 ELSE {v} % 24 END"


RELATIONS: dict[str, str] = {
    "order_cust": _pairs("orders", "o_orderkey", "o_custkey"),
    "order_prio": _pairs("orders", "o_orderkey", "o_orderpriority"),
    "order_status": _pairs("orders", "o_orderkey", "o_orderstatus"),
    "cust_prio": _pairs("orders", "o_custkey", "o_orderpriority"),
    "status_prio": _pairs("orders", "o_orderstatus", "o_orderpriority"),
    "cust_nation": _pairs("customer", "c_custkey", "CAST(c_nationkey AS BIGINT)"),
    "supp_nation": _pairs("supplier", "s_suppkey", "CAST(s_nationkey AS BIGINT)"),
    "nation_region": _pairs("nation", "CAST(n_nationkey AS BIGINT)", "CAST(n_regionkey AS BIGINT)"),
    "order_part": _pairs("lineitem", "l_orderkey", "l_partkey"),
    "order_supp": _pairs("lineitem", "l_orderkey", "l_suppkey"),
    "part_supp": _pairs("lineitem", "l_partkey", "l_suppkey"),
    "order_flag": _pairs("lineitem", "l_orderkey", "l_returnflag"),
    "part_flag": _pairs("lineitem", "l_partkey", "l_returnflag"),
    "cust_supp": "SELECT o_custkey AS c0, l_suppkey AS c1 FROM {orders} JOIN {lineitem} ON o_orderkey = l_orderkey",
    "event_user": _pairs("events", "event_id", "user_id"),
    "event_type": _pairs("events", "event_id", "event_type"),
    "user_type": _pairs("events", "user_id", "event_type"),
    "dense_1": _pairs("lineitem", "l_orderkey % 12", "l_partkey % 12"),
    "dense_2": _pairs("lineitem", "l_orderkey % 12", "l_partkey % 12"),
    "dense_3": _pairs("lineitem", "l_orderkey % 12", "l_partkey % 12"),
    "matching_1": "SELECT a.c_custkey AS c0, b.c_custkey AS c1 FROM {customer} a JOIN {customer} b ON b.c_custkey = a.c_custkey + 1",
    "matching_2": "SELECT a.c_custkey AS c0, b.c_custkey AS c1 FROM {customer} a JOIN {customer} b ON b.c_custkey = a.c_custkey + 1",
    "matching_3": "SELECT b.c_custkey AS c0, a.c_custkey AS c1 FROM {customer} a JOIN {customer} b ON b.c_custkey = a.c_custkey + 2",
    "small_mod": _pairs("lineitem", "l_partkey % 40", "l_suppkey % 40", "l_linenumber = 7"),
    "open_order": "SELECT o_orderkey AS c0 FROM {orders} WHERE o_orderstatus = 'F'",
    "small_part": "SELECT p_partkey AS c0 FROM {part} WHERE p_size < 10",
    "rich_cust": "SELECT c_custkey AS c0 FROM {customer} WHERE c_acctbal > 5000",
    "good_doc": "SELECT doc_id AS c0 FROM {labels} WHERE quality = 1",
    "doc_source": _pairs("documents", "doc_id", "source"),
    "doc2_source": _pairs("documents", "doc_id", "source"),
    "doc_lang": _pairs("documents", "doc_id", "lang"),
    "source_lang": _pairs("documents", "source", "lang"),
    "conv_role": _pairs("conversations", "conv_id", "role"),
    "conv_token": "SELECT conv_id AS c0, token AS c1 FROM (SELECT conv_id, {explode:string_split(lower(text), ' ')} AS token FROM {conversations}) t",
    "role_token": "SELECT role AS c0, token AS c1 FROM (SELECT role, {explode:string_split(lower(text), ' ')} AS token FROM {conversations}) t",
    "benchmark_token": "SELECT item_id AS c0, token AS c1 FROM (SELECT item_id, {explode:string_split(lower(text), ' ')} AS token FROM {benchmark}) t",
    "doc_token": "SELECT doc_id AS c0, token AS c1 FROM (SELECT doc_id, {explode:string_split(lower(text), ' ')} AS token FROM {documents}) t",
    "page_link": "SELECT page_id AS c0, href AS c1 FROM (SELECT page_id, {explode:regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)} AS href FROM {pages}) t",
    "page2_link": "SELECT page_id AS c0, href AS c1 FROM (SELECT page_id, {explode:regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)} AS href FROM {pages}) t",
    "vec_label": "SELECT vec_id AS c0, CAST(label AS BIGINT) AS c1 FROM {embeddings}",
    "vec2_label": "SELECT vec_id AS c0, CAST(label AS BIGINT) AS c1 FROM {embeddings}",
    "vec_bucket": "SELECT vec_id AS c0, CAST({place:embedding} AS BIGINT) AS c1 FROM {embeddings}",
    "bucket_label": "SELECT CAST({place:embedding} AS BIGINT) AS c0, CAST(label AS BIGINT) AS c1 FROM {embeddings}",
    "line_triple": "SELECT l_orderkey AS c0, l_partkey AS c1, l_suppkey AS c2 FROM {lineitem}",
    "first_lines": _pairs("lineitem", "l_orderkey", "l_partkey", "l_linenumber <= 2"),
    "ternary_a": "SELECT l_orderkey % 20 AS c0, l_partkey % 20 AS c1, l_suppkey % 20 AS c2 FROM {lineitem} WHERE l_linenumber = 7",
    "ternary_b": "SELECT l_orderkey % 20 AS c0, l_partkey % 20 AS c1, l_suppkey % 20 AS c2 FROM {lineitem} WHERE l_linenumber = 6",
    "link_order": _pairs("lineitem", "l_orderkey % 20", "l_partkey % 20", "l_linenumber = 5"),
    "link_part": _pairs("lineitem", "l_partkey % 20", "l_suppkey % 20", "l_linenumber = 5"),
    "link_supp": _pairs("lineitem", "l_suppkey % 20", "l_orderkey % 20", "l_linenumber = 5"),
} | {f"hub{i}": _pairs("lineitem", _node("l_orderkey"), _node("l_partkey"), f"CAST(floor(l_quantity) AS BIGINT) % 8 = {i - 1} AND l_suppkey % 100 = 0") for i in range(1, 9)}

_TABLE = re.compile(r"\{(\w+)\}")
#: The place of the largest coordinate.
_PLACE = re.compile(r"\{place:(\w+)\}")
_EXPLODE = re.compile(r"\{explode:((?:[^{}]|\{[^{}]*\})*)\}")


def relation_sql(name: str) -> str:
    """The relation as a set, for the oracle."""
    text = _PLACE.sub(r"list_position(\1, list_max(\1))", _EXPLODE.sub(lambda m: f"unnest({m[1]})", RELATIONS[name]))
    columns = sorted(set(re.findall(r"AS (c\d)\b", text)))
    inner = _TABLE.sub(lambda m: m[1], text)
    return f"SELECT DISTINCT {', '.join(columns)} FROM ({inner}) _r WHERE {' AND '.join(f'{c} IS NOT NULL' for c in columns)}"


def relation(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The relation before duplicates and nulls go; only the columns it needs are read."""
    text = _EXPLODE.sub(lambda m: "explode(" + m[1].replace("string_split(lower(text), ' ')", "split(lower(text), ' ', -1)") + ")", RELATIONS[name])
    text = _PLACE.sub(r"array_position(\1, array_max(\1))", text)
    tables = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in set(_TABLE.findall(text))}
    return spark.sql(text, **tables)


_WIDTH = [T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.DecimalType, T.FloatType, T.DoubleType]


def _common(kinds: list[T.DataType]) -> T.DataType:
    """The wider of the types of one variable."""
    first = kinds[0]
    for k in kinds[1:]:
        if k == first:
            continue
        if type(k) in _WIDTH and type(first) in _WIDTH:
            first = max(first, k, key=lambda t: _WIDTH.index(type(t)))
        else:
            raise TypeError(f"one variable has the types {first.simpleString()} and {k.simpleString()}")
    return first


def bind(q: JoinQuery, frames: dict[str, DataFrame], equal: dict[str, list[tuple[int, int]]] | None = None) -> dict[str, DataFrame]:
    """Atoms' relations as sets with variables for columns: positions renamed, one type a variable, no nulls, no repeats.

    frames is keyed by table; equal holds positions that must agree (from normalise_atoms).
    """
    out: dict[str, DataFrame] = {}
    kinds: dict[str, list[T.DataType]] = {}
    for a in q.atoms:
        df = frames[a.table]
        columns = df.columns
        for i, j in (equal or {}).get(a.name, ()):
            df = df.where(F.col(columns[i]) == F.col(columns[j]))
        gone = {j for _, j in (equal or {}).get(a.name, ())}
        keep = [c for i, c in enumerate(columns) if i not in gone]
        if len(keep) != len(a.vars):
            raise ValueError(f"{a.table} has {len(keep)} columns, {a.name} has {len(a.vars)} variables")
        df = df.select(*(F.col(c).alias(v) for c, v in zip(keep, a.vars)))
        for v in a.vars:
            kind = df.schema[v].dataType
            if isinstance(kind, (T.MapType, T.VariantType)):
                raise TypeError(f"{v}: {kind.simpleString()} values can't be compared")
            kinds.setdefault(v, []).append(kind)
        out[a.name] = df
    types = {v: _common(k) for v, k in kinds.items()}

    def plain(v: str) -> F.Column:
        c = F.col(v).cast(types[v])
        return F.when(F.isnan(c), F.lit(float("nan"))).when(c == 0, F.lit(0.0)).otherwise(c).cast(types[v]) if isinstance(types[v], (T.DoubleType, T.FloatType)) else c

    return {a.name: out[a.name].select(*(plain(v).alias(v) for v in a.vars)).dropna(subset=list(a.vars)).dropDuplicates() for a in q.atoms}


def load(spark: SparkSession, sf_dir: str, q: JoinQuery) -> dict[str, DataFrame]:
    return bind(q, {a.table: relation(spark, sf_dir, a.table) for a in q.atoms})


def set_sizes(spark: SparkSession, sf_dir: str, names: Iterable[str], together: int = 4) -> dict[str, int]:
    """How many facts each relation has as a set. Relations of one text are counted once, a few in a job."""
    alike: dict[str, list[str]] = {}
    for n in names:
        alike.setdefault(RELATIONS[n], []).append(n)
    first, out = sorted(own[0] for own in alike.values()), {}
    for i in range(0, len(first), together):
        each = [relation(spark, sf_dir, n).dropna().distinct().agg(F.count(F.lit(1)).alias("n")).select(F.lit(n).alias("name"), "n") for n in first[i : i + together]]
        out |= {r["name"]: r["n"] for r in reduce(DataFrame.unionByName, each).collect()}
        del each
        gc.collect()
        spark.sparkContext._jvm.System.gc()  # shuffle files of the job go
    return {n: out[own[0]] for own in alike.values() for n in own}


def join_sql(q: JoinQuery, head: tuple[str, ...] | None = None, what: str = "") -> str:
    """The join for the oracle: relations as sets, equal variables equated."""
    where, first = [], {}
    for i, a in enumerate(q.atoms):
        for j, v in enumerate(a.vars):
            if v in first:
                where.append(f"{first[v]} = t{i}.c{j}")
            else:
                first[v] = f"t{i}.c{j}"
    tables = ", ".join(f"({relation_sql(a.table)}) t{i}" for i, a in enumerate(q.atoms))
    columns = what or ("DISTINCT " if head is not None else "") + ", ".join(f'{first[v]} AS "{v}"' for v in (head or q.head))
    return f"SELECT {columns} FROM {tables}" + (f" WHERE {' AND '.join(where)}" if where else "")
