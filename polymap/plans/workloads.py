"""The experiment workloads as target queries; each projects attributes that it names anyway, or aggregates."""

from __future__ import annotations

from .algebra import Query, target

NAMES = ["Customer#000000007", "Supplier#000000007"]
AREAS = ["NATION_7", "ASIA"]


def w1() -> Query:
    return target().scan("PO").where("client_no", "=", 7).where("priority", "in", ["2-HIGH", "BUILDING"]).where("invoice_to", "in", NAMES).select("client_no", "priority", "invoice_to")


def w2() -> Query:
    return target().scan("PO").scan("Item").where("quantity", "=", 10).where("item_num", "=", 1).select("Item.item_num", "Item.quantity")


def w3() -> Query:
    q = target().scan("PO").scan("Item", "Item1").scan("Item", "Item2").where("PO.client_no", "=", 7).where("Item1.item_num", "=", 1)
    return q.join("Item1.order_num", "Item2.order_num").join("PO.order_num", "Item1.order_num").select("Item1.order_num", "PO.client_no")


def w4() -> Query:
    q = target().scan("PO", "PO1").scan("PO", "PO2").scan("Item", "Item1").scan("Item", "Item2").where("Item1.item_num", "=", 1)
    return q.join("PO1.order_num", "PO2.order_num").join("Item1.order_num", "Item2.order_num").select("Item1.order_num")


def w5() -> Query:
    return target().scan("PO").where("client_no", "=", 7).where("company", "in", NAMES).where("invoice_to", "in", NAMES).where("area", "in", AREAS).count()


def w6() -> Query:
    return target().scan("PO").where("client_no", "=", 7).where("invoice_to", "in", [*NAMES, "NATION_7"]).where("deliver_area", "in", AREAS).select("client_no", "invoice_to", "deliver_area")


def w7() -> Query:
    return target().scan("PO").scan("Item").where("Item.order_num", "=", 1).where("PO.deliver_to", "in", NAMES).where("PO.deliver_area", "in", AREAS).select("Item.item_num", "PO.deliver_to")


def w8() -> Query:
    return target().scan("PO").where("bill_to", "in", NAMES).where("ship_area", "in", AREAS).where("client_no", "=", 7).select("bill_to", "ship_area", "client_no")


def w9() -> Query:
    return target().scan("PO").scan("Item").where("PO.client_no", "=", 7).where("PO.bill_area", "in", AREAS).where("Item.item_num", "=", 1).sum("Item.price")


def w10() -> Query:
    return target().scan("PO").scan("Item").where("PO.invoice_to", "in", NAMES).where("PO.bill_area", "in", AREAS).count()


def selections(n: int) -> Query:
    """One to five selections on one relation."""
    q = target().scan("PO")
    steps = [("client_no", "=", 7), ("priority", "in", ["2-HIGH", "BUILDING"]), ("invoice_to", "in", NAMES), ("state", "in", ["F", "R"]), ("area", "in", AREAS)]
    for step in steps[:n]:
        q = q.where(*step)
    return q.select("client_no")


def self_joins(n: int) -> Query:
    """One to three joins of a relation with itself on the order number."""
    q = target().scan("PO", "PO1").where("PO1.client_no", "=", 7)
    for k in range(2, n + 2):
        q = q.scan("PO", f"PO{k}").join(f"PO{k - 1}.order_num", f"PO{k}.order_num")
    return q.select("PO1.order_num")


#: name -> (query, target schema)
WORKLOADS = {"w1": (w1, "A"), "w2": (w2, "A"), "w3": (w3, "A"), "w4": (w4, "A"), "w5": (w5, "A"), "w6": (w6, "B"), "w7": (w7, "B"), "w8": (w8, "C"), "w9": (w9, "C"), "w10": (w10, "C")}
