"""Fixed schemas of what is stored and returned; nothing is inferred from data."""

from __future__ import annotations

from pyspark.sql import types as T

EVENTS = T.StructType().add("event_id", "long").add("ts", "timestamp").add("user_id", "long").add("event_type", "string").add("value", "double").add("props", "string")
PROPS = "k INT"

TOPK = "t INT, rank INT, session_id BIGINT, prefix_len INT, score DOUBLE"
LEDGER = "method STRING, t INT, segment STRING, ops BIGINT"

EVENT_PAYLOAD = "struct<kind:string,value:double,k:int>"
ORDER_PAYLOAD = "struct<priority:string,status:string,price:double>"
LINE_PAYLOAD = "struct<brand:string,ptype:string,returnflag:string,qty:double,price:decimal(12,2)>"
TURN_PAYLOAD = "struct<role:string,tokens:array<string>>"


def session_schema(payload: T.DataType) -> T.StructType:
    """The packed form of a repository with payloads of this type."""
    return T.StructType().add("session_id", "long").add("owner", "long").add("len", "integer").add("payloads", T.ArrayType(payload)).add("started_at", "timestamp").add("added_version", "integer")
