"""Declared schemas, table groups, queues and operations."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import types as T

_L, _S, _I, _D, _N = T.LongType(), T.StringType(), T.IntegerType(), T.DoubleType(), T.TimestampNTZType()


def _schema(**columns: T.DataType) -> T.StructType:
    return T.StructType([T.StructField(k, v) for k, v in columns.items()])


#: The input tables; nothing is inferred.
TABLES = {
    "pages": _schema(page_id=_L, url=_S, html=_S),
    "documents": _schema(doc_id=_L, text=_S, lang=_S, source=_S, n_chars=_L),
    "labels": _schema(doc_id=_L, quality=_I, toxic=_I),
    "benchmark": _schema(item_id=_L, text=_S),
    "conversations": _schema(conv_id=_L, turn=_L, role=_S, text=_S),
    "embeddings": _schema(vec_id=_L, embedding=T.ArrayType(T.FloatType()), label=_I),
    "events": _schema(event_id=_L, ts=_N, user_id=_L, event_type=_S, value=_D, props=_S),
    "lineitem": _schema(l_orderkey=_L, l_partkey=_L, l_suppkey=_L, l_linenumber=_I, l_quantity=_D, l_extendedprice=_D, l_discount=_D, l_tax=_D, l_returnflag=_S, l_linestatus=_S, l_shipdate=_N),
    "orders": _schema(o_orderkey=_L, o_custkey=_L, o_orderstatus=_S, o_totalprice=_D, o_orderdate=_N, o_orderpriority=_S),
    "customer": _schema(c_custkey=_L, c_name=_S, c_nationkey=_I, c_acctbal=_D, c_mktsegment=_S),
    "supplier": _schema(s_suppkey=_L, s_name=_S, s_nationkey=_I, s_acctbal=_D),
    "part": _schema(p_partkey=_L, p_name=_S, p_brand=_S, p_type=_S, p_size=_I, p_retailprice=_D),
    "nation": _schema(n_nationkey=_I, n_name=_S, n_regionkey=_I),
    "region": _schema(r_regionkey=_I, r_name=_S),
}
#: State tables of a group whose objects are found by name.
KEY_INDEX = _schema(region=_I, key_hash=_L, oid=_L)
KEY_TEXT = _schema(region=_I, oid=_L, key_text=_S)
OBJECT_INFO = _schema(region=_I, oid=_L, first_seq=_L, state=_S, score=_L, n_in=_L, n_out=_L)
CHUNKS = _schema(region=_I, oid=_L, chunk_no=_I, members=T.ArrayType(_L))
REGISTRY = _schema(region=_I, key_hash=_L, key_text=_S, oid=_L, first_seq=_L)
HITS = _schema(region=_I, word_oid=_L, doc_id=_L, positions=T.ArrayType(_I), score=_L)


@dataclass(frozen=True)
class TableGroup:
    """Tables sliced by one function of one key. Groups may have different numbers of regions."""

    name: str
    regions: int
    how: str = "range"
    mode: str = "portable"
    hash_bits: int = 32


@dataclass(frozen=True)
class QueueSpec:
    """Pending inputs of one operation, sliced like the group that the operation works on."""

    op: str
    group: str
    columns: tuple[str, ...]


@dataclass(frozen=True)
class Operation:
    """A routine that reads and writes the tables of one group, inside one region, and starts others by queues.

    run(tables, inputs) -> (changed tables, emitted inputs by operation). tables and inputs hold slices of the same
    regions; the routine must join them on the slice's columns only.
    """

    name: str
    group: str
    reads: tuple[str, ...]
    writes: tuple[str, ...]
    run: Callable[[dict[str, DataFrame], DataFrame], tuple[dict[str, DataFrame], dict[str, DataFrame]]] = field(compare=False)
    emits: tuple[str, ...] = ()
    order: str = "commutes"  # or "barrier": only after every earlier operation
    appends: tuple[str, ...] = ()  # written tables of which the routine returns new rows only (copart.store)

    @staticmethod
    def from_dataframe(name: str, group: str, table: str, fn: Callable[[DataFrame, DataFrame], DataFrame], **more) -> Operation:
        """fn(table slice, inputs) -> the table's new rows."""
        return Operation(name, group, (table,), (table,), lambda t, q: ({table: fn(t[table], q)}, {}), **more)

    @staticmethod
    def from_sql(name: str, group: str, table: str, sql: str, **more) -> Operation:
        """A query over the views `state` and `inputs`."""

        def run(tables, inputs):
            return {table: inputs.sparkSession.sql(sql, state=tables[table], inputs=inputs)}, {}

        return Operation(name, group, (table,), (table,), run, **more)

    @staticmethod
    def from_pandas(name: str, group: str, table: str, fn, **more) -> Operation:
        """fn(state, inputs) -> new state, pandas frames of one region; only where columns can't express the routine."""

        def run(tables, inputs):
            state = tables[table]
            return {table: state.groupBy("region").cogroup(inputs.groupBy("region")).applyInPandas(fn, state.schema)}, {}

        return Operation(name, group, (table,), (table,), run, **more)


def validate_single_region(op: Operation, groups: dict[str, TableGroup], tables: dict[str, str]) -> None:
    """Raises unless all tables that the operation uses are of its own group; tables: the group of each table."""
    if op.group not in groups:
        raise ValueError(f"{op.name}: no group {op.group!r}")
    for name in (*op.reads, *op.writes):
        if tables.get(name) != op.group:
            raise ValueError(f"{op.name} works on {op.group!r} but {name!r} is of {tables.get(name)!r}: split it and chain the parts by a queue")
