"""Explicit schemas as DDL: relations of the engine and the columns read from the given tables."""

from __future__ import annotations

OBJECT = "oid long, x double, y double, a array<double>, category string"
POSITION = "qid long, tick long, ts timestamp, x double, y double"
BLOCK = "level int, block_id long, parent_id long, lo array<double>, hi array<double>, amin array<double>, amax array<double>, n long"
SKY_ZONE = "qid long, members array<long>, pieces array<array<struct<x: double, y: double>>>, edges int, area double, survivors array<long>, lemma7 long, examined long"
TOPK_ZONE = "qid long, m int, radius double, result array<long>, carry array<long>, survivors long"
COST = "qid long, tick long, method string, recomputed boolean, nodes_read long, rows_read long, server_us double, client_us double, radius double, edges int"
EDGE = "src long, dst long, length double"

TABLES: dict[str, str] = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "pages": "page_id long, url string, html string",
    "benchmark": "item_id long, text string",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
}
