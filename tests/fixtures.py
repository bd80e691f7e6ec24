"""Worked examples: tickets, a static trace, dynamic groups."""

from partialsky.domains.order import PoDomain, preference_domain
from partialsky.spec import SkylineSpec, po, to

TICKETS = [("p1", 1800, 0, "a"), ("p2", 2000, 0, "a"), ("p3", 1800, 0, "b"), ("p4", 1200, 1, "b"), ("p5", 1400, 1, "a"), ("p6", 1000, 1, "b"), ("p7", 1000, 1, "d"), ("p8", 1800, 1, "c"), ("p9", 500, 2, "d"), ("p10", 1200, 2, "c")]
TICKET_SCHEMA = "ticket string, price int, stops int, airline string"
FIRST = PoDomain.from_edges("abcd", [("a", "b"), ("a", "c"), ("b", "d"), ("c", "d")])
SECOND = PoDomain.from_edges("abcd", [("b", "a")])
EMPTY = PoDomain.from_edges("abcd", [])

TRACE = [("p1", 2, "c"), ("p2", 3, "d"), ("p3", 1, "h"), ("p4", 8, "a"), ("p5", 6, "e"), ("p6", 7, "c"), ("p7", 9, "b"), ("p8", 4, "i"), ("p9", 2, "f"), ("p10", 3, "g"), ("p11", 5, "g"), ("p12", 7, "f"), ("p13", 9, "h")]
TRACE_SCHEMA = "id string, a1 int, a2 string"
TRACE_TREE = [("a", "b"), ("b", "c"), ("b", "d"), ("b", "e"), ("c", "f"), ("d", "g"), ("g", "h"), ("g", "i")]
NINE = PoDomain.from_edges("abcdefghi", [*TRACE_TREE, ("c", "g"), ("e", "g"), ("f", "h")])

GROUPS = [("p1", 1, 2, "a"), ("p2", 3, 1, "a"), ("p3", 3, 3, "a"), ("p4", 4, 4, "a"), ("p5", 2, 2, "b"), ("p6", 1, 4, "b"), ("p7", 2, 5, "c"), ("p8", 4, 4, "c"), ("p9", 5, 5, "c"), ("p10", 7, 2, "c")]
GROUP_SCHEMA = "id string, a1 int, a2 int, a3 string"
Q1 = preference_domain([("b", "c")], values="abc")
Q2 = preference_domain([("a", "b"), ("c", "b")], values="abc")


def tickets_spec(order, **how):
    return SkylineSpec([to("price"), to("stops"), *([po("airline", order)] if order else [])], **how)


def trace_spec(**how):
    return SkylineSpec([to("a1"), po("a2", NINE)], forest=TRACE_TREE, **how)
