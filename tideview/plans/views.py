"""The views on the given tables."""

from __future__ import annotations

from .spec import ViewSpec

V1 = ViewSpec("v1", (("e", "events"),), {"event_id": "e.event_id", "user_id": "e.user_id", "v_cents": "e.v_cents"}, where="e.event_type = 'purchase'")
V2 = ViewSpec("v2", (("c", "customer"), ("o", "orders")), {"c_custkey": "c.c_custkey", "c_mktsegment": "c.c_mktsegment", "o_orderkey": "o.o_orderkey", "o_orderstatus": "o.o_orderstatus"}, on=("c.c_custkey = o.o_custkey",))
V3 = ViewSpec(
    "v3",
    (("c", "customer"), ("o", "orders"), ("l", "lineitem")),
    {"c_mktsegment": "c.c_mktsegment", "o_orderkey": "o.o_orderkey", "o_orderstatus": "o.o_orderstatus", "l_linenumber": "l.l_linenumber", "l_cents": "l.l_cents"},
    on=("c.c_custkey = o.o_custkey", "o.o_orderkey = l.l_orderkey"),
    where="o.o_orderstatus <> 'P'",
)
V4 = ViewSpec(
    "v4",
    (("l", "lineitem"), ("o", "orders"), ("p", "part"), ("s", "supplier")),
    {"l_orderkey": "l.l_orderkey", "l_linenumber": "l.l_linenumber", "l_cents": "l.l_cents", "o_orderstatus": "o.o_orderstatus", "p_brand": "p.p_brand", "s_nationkey": "s.s_nationkey"},
    on=("l.l_orderkey = o.o_orderkey", "l.l_partkey = p.p_partkey", "l.l_suppkey = s.s_suppkey"),
)
V5 = ViewSpec("v5", (("r", "region"), ("n", "nation"), ("s", "supplier")), {"r_name": "r.r_name", "n_name": "n.n_name", "s_suppkey": "s.s_suppkey"}, on=("r.r_regionkey = n.n_regionkey", "n.n_nationkey = s.s_nationkey"))
V6 = ViewSpec(
    "v6",
    (("a", "events"), ("b", "events")),
    {"click_id": "a.event_id", "purchase_id": "b.event_id", "user_id": "a.user_id"},
    on=("a.user_id = b.user_id", "a.event_type = 'click'", "b.event_type = 'purchase'", "b.ts > a.ts", "b.ts <= a.ts + INTERVAL '1' HOUR"),
)
V7 = ViewSpec("v7", (("d", "documents"), ("l", "labels")), {"doc_id": "d.doc_id", "lang": "d.lang", "quality": "l.quality"}, on=("d.doc_id = l.doc_id",), where="l.quality = 1")
V8 = tuple(ViewSpec(f"v8_{s.lower()}", V2.positions, V2.select, V2.on, f"o.o_orderstatus = '{s}'") for s in ("F", "O"))
V10 = ViewSpec("v10", (("s", "supplier"), ("c", "customer")), {"s_suppkey": "s.s_suppkey", "c_custkey": "c.c_custkey"}, on=("s.s_nationkey = c.c_nationkey", "s.s_balance < c.c_balance"))
V11 = ViewSpec("v11", (("e", "embeddings"), ("d", "documents")), {"vec_id": "e.vec_id", "embedding": "e.embedding", "lang": "d.lang"}, on=("e.vec_id = d.doc_id",))
V12 = ViewSpec("v12", (("u", "conversations"), ("a", "conversations")), {"conv_id": "u.conv_id", "turn": "u.turn"}, on=("u.conv_id = a.conv_id", "u.turn + 1 = a.turn", "u.role = 'user'", "a.role = 'assistant'"))
V13 = ViewSpec("v13", (("p", "pages"),), {"page_id": "p.page_id", "host": "p.host"})
V14 = ViewSpec("v14", (("d", "document_texts"), ("b", "benchmark")), {"doc_id": "d.doc_id", "item_id": "b.item_id"}, on=("contains(d.text, b.item_text)",))

CASCADE3 = (
    ViewSpec("customer_orders", (("c", "customer"), ("o", "orders")), {"c_mktsegment": "c.c_mktsegment", "o_orderkey": "o.o_orderkey", "o_orderstatus": "o.o_orderstatus"}, on=("c.c_custkey = o.o_custkey",), where="o.o_orderstatus <> 'P'"),
    ViewSpec("v3_cascade", (("x", "customer_orders"), ("l", "lineitem")), {"c_mktsegment": "x.c_mktsegment", "o_orderkey": "x.o_orderkey", "o_orderstatus": "x.o_orderstatus", "l_linenumber": "l.l_linenumber", "l_cents": "l.l_cents"}, on=("x.o_orderkey = l.l_orderkey",)),
)
