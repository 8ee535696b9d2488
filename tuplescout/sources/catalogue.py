"""The property catalogue: which columns of which tables are edges of which label."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Property:
    """One label: subjects and objects as SQL expressions over a table; `keyed` if a subject has one row there."""

    name: str
    table: str
    subj_kind: str
    subj: str
    obj_kind: str
    obj: str
    where: str = "true"
    keyed: bool = True


def _did(event: str) -> Property:
    return Property(f"did_{event}", "events", "customer", "user_id", "key", "cast(get_json_object(props, '$.k') as long)", f"event_type = '{event}'", False)


CATALOGUE: tuple[Property, ...] = (
    Property("in_region", "nation", "nation", "n_nationkey", "region", "n_regionkey"),
    Property("customer_nation", "customer", "customer", "c_custkey", "nation", "c_nationkey"),
    Property("customer_segment", "customer", "customer", "c_custkey", "segment", "c_mktsegment"),
    Property("supplier_nation", "supplier", "supplier", "s_suppkey", "nation", "s_nationkey"),
    Property("part_brand", "part", "part", "p_partkey", "brand", "p_brand"),
    Property("part_type", "part", "part", "p_partkey", "type", "p_type"),
    Property("part_name", "part", "part", "p_partkey", "pname", "p_name"),
    Property("part_size", "part", "part", "p_partkey", "size", "p_size"),
    Property("placed_by", "orders", "order", "o_orderkey", "customer", "o_custkey"),
    Property("order_priority", "orders", "order", "o_orderkey", "priority", "o_orderpriority"),
    Property("order_status", "orders", "order", "o_orderkey", "status", "o_orderstatus"),
    Property("order_year", "orders", "order", "o_orderkey", "year", "year(o_orderdate)"),
    Property("order_part", "lineitem", "order", "l_orderkey", "part", "l_partkey", keyed=False),
    Property("order_supplier", "lineitem", "order", "l_orderkey", "supplier", "l_suppkey", keyed=False),
    Property("order_returned", "lineitem", "order", "l_orderkey", "part", "l_partkey", "l_returnflag = 'R'", False),
    Property("part_supplier", "lineitem", "part", "l_partkey", "supplier", "l_suppkey", keyed=False),
    *map(_did, ("view", "click", "purchase", "signup", "error")),
    Property("doc_lang", "documents", "doc", "doc_id", "lang", "lang"),
    Property("doc_source", "documents", "doc", "doc_id", "source", "source"),
    Property("doc_quality", "labels", "doc", "doc_id", "quality", "quality"),
    Property("doc_toxic", "labels", "doc", "doc_id", "toxic", "toxic"),
    Property("page_host", "pages", "page", "page_id", "host", "regexp_extract(url, '^https?://([^/?#]+)', 1)"),
    Property("page_lang", "pages", "page", "page_id", "lang", "regexp_extract(url, '^https?://[^/]+/([a-z][a-z])/', 1)"),
    Property("conv_role", "conversations", "conv", "conv_id", "role", "role", keyed=False),
    Property("vec_label", "embeddings", "vec", "vec_id", "label", "label"),
)
