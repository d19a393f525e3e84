"""Items and rules of the experiments on the given tables."""

from __future__ import annotations

from linkrules.functions.distances import Item
from linkrules.operators.rules import attr, link_rule

PAGE_ITEMS = [
    Item("title", "string", (0, 2, 5)),
    Item("length", "number", (0, 10, 50)),
    Item("paragraphs", "number", (0, 1)),
    Item("lang", "exact", (0,), drives=False),
    Item("domain", "exact", (0,), drives=False),
]
#: Pages without the items of few values, whose blocks hold most pairs.
SELECTIVE_PAGE_ITEMS = [PAGE_ITEMS[0], PAGE_ITEMS[1], PAGE_ITEMS[4]]
PAGE_RULES = [link_rule(attr("length", 0), attr("title", 5)), link_rule(attr("length", 50), attr("paragraphs", 0), attr("title", 5))]
CUSTOMER_ITEMS = [
    Item("name", "string", (0, 1)),
    Item("balance", "number", (0, 0.5, 1)),
    Item("nation", "exact", (0,), drives=False),
    Item("segment", "exact", (0,), drives=False),
]
CUSTOMER_RULES = [
    link_rule(attr("name", 0)),
    link_rule(attr("balance", 1), attr("name", 1), attr("nation", 0), attr("segment", 0)),
    link_rule(attr("balance", 0.5), attr("name", 1), attr("nation", 0)),
    link_rule(attr("balance", 0), attr("nation", 0)),
    link_rule(attr("balance", 0), attr("name", 1)),
]
#: Customers are blocked by what tells them apart.
CUSTOMER_BLOCKS = [Item("name", "string", (0, 1)), Item("balance", "number", (0, 0.5, 1))]
PART_ITEMS = [Item("name", "string", (0, 1)), Item("brand", "string", (0, 2)), Item("kind", "exact"), Item("size", "number", (0, 1)), Item("price", "number", (0, 0.1))]
SUPPLIER_ITEMS = [Item("balance", "number", (0, 0.5, 1)), Item("name", "string", (0, 1)), Item("nation", "exact", (0,), drives=False)]
ORDER_ITEMS = [Item("price", "number", (0, 0.5, 1)), Item("day", "days", (0, 1)), Item("customer", "exact", (0,)), Item("priority", "exact", (0,), drives=False)]
DOCUMENT_ITEMS = [Item("first_line", "string", (0, 2)), Item("size", "number", (0, 10)), Item("lang", "exact", (0,), drives=False), Item("source", "exact", (0,), drives=False)]
