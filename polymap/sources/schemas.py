"""Target schemas over the given tables, with the candidates of each attribute, and literal worked examples."""

from __future__ import annotations

from decimal import Decimal
from functools import cache

from pyspark.sql import SparkSession

from .catalog import Catalog
from .model import Mapping, TargetSchema, best_mappings

# Target attribute <- source attribute score-in-hundredths, ...
T_A = """
PO.order_num: orders.o_orderkey 90, lineitem.l_orderkey 88
PO.client_no: orders.o_custkey 84, customer.c_custkey 83, events.user_id 79
PO.invoice_to: customer.c_name 83, supplier.s_name 82
PO.priority: orders.o_orderpriority 85, customer.c_mktsegment 82
PO.state: orders.o_orderstatus 93, lineitem.l_returnflag 70
PO.amount: orders.o_totalprice 92, lineitem.l_extendedprice 66
PO.placed_on: orders.o_orderdate 94, events.ts 60
PO.company: supplier.s_name 80, customer.c_name 78
PO.area: nation.n_name 83, region.r_name 81
PO.credit: customer.c_acctbal 90, supplier.s_acctbal 68
PO.area_no: nation.n_nationkey 90
PO.zone_no: region.r_regionkey 88
Item.order_num: lineitem.l_orderkey 91, orders.o_orderkey 89
Item.item_num: lineitem.l_partkey 84, part.p_partkey 83, lineitem.l_linenumber 80
Item.quantity: lineitem.l_quantity 87, part.p_size 84
Item.unit_price: part.p_retailprice 91, lineitem.l_extendedprice 72
Item.rebate: lineitem.l_discount 92
Item.levy: lineitem.l_tax 95
Item.sent_on: lineitem.l_shipdate 96
Item.line_state: lineitem.l_linestatus 92
Item.vendor_no: lineitem.l_suppkey 90, supplier.s_suppkey 70
Item.label: part.p_name 90, part.p_type 60
Item.make: part.p_brand 93
"""
T_B = """
PO.order_num: orders.o_orderkey 88, lineitem.l_orderkey 86
PO.client_no: orders.o_custkey 82, customer.c_custkey 80
PO.invoice_to: customer.c_name 80, supplier.s_name 79, nation.n_name 75
PO.deliver_to: supplier.s_name 77, customer.c_name 76
PO.deliver_area: nation.n_name 81, region.r_name 80
PO.amount: orders.o_totalprice 90
PO.placed_on: orders.o_orderdate 90
PO.segment: customer.c_mktsegment 90
Item.order_num: lineitem.l_orderkey 89, orders.o_orderkey 86
Item.item_num: lineitem.l_partkey 82, part.p_partkey 81
Item.unit_price: lineitem.l_extendedprice 80, part.p_retailprice 79
Item.quantity: lineitem.l_quantity 93
Item.label: part.p_name 90
Item.sent_on: lineitem.l_shipdate 90
"""
T_C = """
PO.bill_to: customer.c_name 84, supplier.s_name 82
PO.invoice_to: supplier.s_name 81, customer.c_name 80
PO.bill_area: nation.n_name 82, region.r_name 81
PO.ship_area: region.r_name 80, nation.n_name 79
PO.client_no: orders.o_custkey 83, customer.c_custkey 82
PO.order_num: orders.o_orderkey 93
PO.priority: orders.o_orderpriority 92, customer.c_mktsegment 70
PO.amount: orders.o_totalprice 90
PO.placed_on: orders.o_orderdate 90
Item.item_num: lineitem.l_partkey 85, part.p_partkey 84, lineitem.l_linenumber 82
Item.price: lineitem.l_extendedprice 83, part.p_retailprice 82
Item.quantity: lineitem.l_quantity 86, part.p_size 83
Item.vendor_no: lineitem.l_suppkey 90
Item.label: part.p_name 92
Item.line_state: lineitem.l_linestatus 90
Item.make: part.p_brand 90
"""
T_D = """
Article.id: documents.doc_id 90, pages.page_id 70, conversations.conv_id 60
Article.body: documents.text 92, pages.html 70, conversations.text 68, benchmark.text 66
Article.lang: documents.lang 95
Article.origin: documents.source 80, pages.url 70, conversations.role 40
Article.size: documents.n_chars 85
Article.grade: labels.quality 80, labels.toxic 55
"""
T_E = """
Event.user_no: events.user_id 92, events.event_id 60
Event.kind: events.event_type 90, events.props 45
Event.amount: events.value 80
"""


def parse(name: str, text: str) -> TargetSchema:
    out = {}
    for line in text.strip().splitlines():
        target, _, options = line.partition(": ")
        out[target] = tuple((a, int(s)) for a, s in (x.split() for x in options.split(", ")))
    return TargetSchema(name, out)


SCHEMAS = {name: parse(name, text) for name, text in (("A", T_A), ("B", T_B), ("C", T_C), ("D", T_D), ("E", T_E))}


@cache
def mapping_set(name: str, h: int) -> list[Mapping]:
    return best_mappings(SCHEMAS[name], h)


# The worked example: three customers, five mappings, and two small relations of our own.
PERSON = TargetSchema("person", {a: () for a in ("Person.pname", "Person.phone", "Person.addr", "Person.nation", "Order.item", "Order.total")})


def person_mappings() -> list[Mapping]:
    common = {"Person.pname": "customer.cname", "Person.nation": "nation3.name", "Order.item": "corder.title", "Order.total": "corder.amount"}
    rows = [("0.3", "ophone", "oaddr"), ("0.2", "ophone", "oaddr"), ("0.2", "ophone", "haddr"), ("0.2", "hphone", "haddr")]
    out = [Mapping(k + 1, Decimal(p), common | {"Person.phone": f"customer.{phone}", "Person.addr": f"customer.{addr}"}) for k, (p, phone, addr) in enumerate(rows)]
    last = {"Person.phone": "customer.ophone", "Person.addr": "customer.haddr", "Order.item": "nation3.name", "Order.total": "corder.amount"}
    return [*out, Mapping(5, Decimal("0.1"), last)]


def person_catalog(spark: SparkSession) -> Catalog:
    frames = {
        "customer": spark.sql("SELECT * FROM VALUES ('t1','Alice','123','789','aaa','hk'), ('t2','Bob','456','123','bbb','hk'), ('t3','Cindy','456','789','aaa','aaa') AS c(cid, cname, ophone, hphone, oaddr, haddr)"),
        "corder": spark.sql("SELECT * FROM VALUES ('o1','pen',10.0D), ('o2','ink',20.0D) AS o(oid, title, amount)"),
        "nation3": spark.sql("SELECT * FROM VALUES ('x','x') AS n(nid, name) WHERE false"),
    }
    return Catalog(spark, frames=frames)
