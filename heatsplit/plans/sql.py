"""Pieces of SQL that the statements share: traces, logs, heat and hot sets, written for any engine with md5 and windows."""

from __future__ import annotations

A = 0.05
E0 = 1.0


def h32(seed: str, col: str = "seq") -> str:
    return f"CAST('0x' || substr(md5('{seed}:' || CAST({col} AS VARCHAR)), 1, 8) AS BIGINT)"


RAW = """raw AS (
  SELECT row_number() OVER (ORDER BY l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice) - 1 AS seq,
         l_orderkey AS txn_id, l_partkey AS record_id, l_suppkey AS supplier_id, l_shipdate AS ts
  FROM lineitem)"""
EVENTS = "raw AS (SELECT event_id AS seq, event_id AS txn_id, user_id AS record_id, ts FROM events)"
N_PART = "(SELECT count(*) FROM part)"
N_CUSTOMER = "(SELECT count(*) FROM customer)"


def zipf(source: str = RAW, n: str = N_PART) -> str:
    rank = f"CAST(floor(exp({h32('1')} / 4294967296.0 * ln({n} + 1))) AS BIGINT)"
    return f"{source}, z AS (SELECT seq, txn_id, {rank} AS record_id FROM raw)"


def nonuniform(n: str = N_CUSTOMER, a: int = 127, shift: int = 4) -> str:
    return f"{RAW}, z AS (SELECT seq, txn_id, (({h32('1')} % {n}) | (({h32('2')} % {a + 1}) << {shift})) % {n} AS record_id FROM raw)"


def log(size: str | int, table: str = "z", name: str = "log") -> str:
    return f"{name} AS (SELECT DISTINCT record_id, seq // {size} AS slice FROM {table})"


def heat(a: float = A, e0: float = E0, log_name: str = "log", name: str = "heat", tail: str | None = None) -> str:
    tail = tail or f"{e0} * pow(1 - {a}, (SELECT max(slice) - min(slice) + 1 FROM {log_name}))"
    return f"{name} AS (SELECT record_id, sum({a} * pow(1 - {a}, (SELECT max(slice) FROM {log_name}) - slice)) + {tail} AS heat FROM {log_name} GROUP BY record_id)"


def hot(k: str | int, heat_name: str = "heat", name: str = "hot") -> str:
    return f"{name} AS (SELECT record_id, heat, row_number() OVER (ORDER BY round(heat, 12) DESC, record_id) AS rank FROM {heat_name} QUALIFY rank <= {k})"


def with_(*parts: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n"


#: Sizes that follow the tables: a slice is 1 % of the records, a hot set 10 %.
SLICE_PART = f"greatest(1, {N_PART} // 100)"
K_PART = f"({N_PART} // 10)"
SLICE_CUSTOMER = f"greatest(1, {N_CUSTOMER} // 100)"
K_CUSTOMER = f"({N_CUSTOMER} // 10)"
SLICE_EVENTS = 10
ZIPF_LOG = zipf() + ",\n" + log(SLICE_PART)
NONUNIFORM_LOG = nonuniform() + ",\n" + log(SLICE_CUSTOMER)
EVENTS_LOG = EVENTS + ",\n" + log(SLICE_EVENTS, "raw")
