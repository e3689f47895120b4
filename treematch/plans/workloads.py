"""The experiment workloads as patterns over the carriers."""

from __future__ import annotations

from pyspark.sql import functions as F

from treematch.plans.pattern import FOLLOWING, NONE, Node, Pattern, parse_path

# Nine timed queries: wide and shallow, scalable with branches, deep and recursive.
NINE: dict[str, tuple[str, Pattern]] = {
    "b1": ("orders", parse_path("//catalog/order[./priority]/item")),
    "b2": ("orders", parse_path("//order[./item][.//status]//orderdate")),
    "b3": ("orders", parse_path("//order[./item][.//priority]//orderdate")),
    "a1": ("sites", parse_path("/site//orders[./order/item]//urgent")),
    "a2": ("sites", parse_path("//customers/customer[./account/credit]//order/urgent")),
    "a3": ("sites", parse_path("//order[./orderdate]/item//returned")),
    "t1": ("pages", parse_path("//body//p//b[./p/b]/br")),
    "t2": ("pages", parse_path("//body//p//b[./br]/p/b")),
    "t3": ("pages", parse_path("//article[./h1]//b[./p]")),
}

MORE: dict[str, tuple[str, Pattern]] = {
    "x_heading": ("pages", parse_path("//article[./h1]/p")),
    "x_nav": ("pages", parse_path("//body[./nav//a]//b[./br]/p")),
    "x_repeated_label": ("pages", parse_path("//p[./b]//p//b[./br]/p")),
    "x_title": ("pages", parse_path("//html[./head/title]//article//p[./b]")),
    "x_nested": ("pages", parse_path("//p//p//b")),
    "x_list": ("pages", parse_path("//ul/li/a")),
    "x_wildcard": ("pages", parse_path("//*[./br]/p")),
    "x_bold": ("pages", parse_path("//b//b")),
    "x_anchored": ("pages", parse_path("/html/body[.//b]//p")),
    "x_empty": ("pages", parse_path("//li[./a]//b")),
    "x_replies": ("threads", parse_path("//user//assistant")),
    "x_sessions": ("sessions", parse_path("//session[./error]/purchase/prop")),
    "x_texts": ("texts", parse_path("//doc[./label/quality]/line")),
}

# On one document as large as the tables: a hub above two branches, and patterns whose fragments stay small.
HUB: dict[str, Pattern] = {
    "h_items": parse_path("/site//orders[./order/urgent]//item").roles("item"),
    "h_orders": parse_path("//orders/order[./urgent]/item"),
    "h_path": parse_path("/site//order/item"),
}

_B1, _A2 = NINE["b1"][1], NINE["a2"][1]
# Ablations over roles: all return; a branch only tested; the repeated child only tested; grouped; optional edges.
ROLES: dict[str, tuple[str, Pattern]] = {
    "b_all": ("orders", _B1),
    "b_branch_tested": ("orders", _B1.roles("catalog order item")),
    "b_items_tested": ("orders", _B1.roles("catalog order priority")),
    "b_items_grouped": ("orders", _B1.roles("catalog order", "item")),
    "a_all": ("sites", _A2),
    "a_branch_tested": ("sites", _A2.roles("customers customer order urgent")),
    "a_leaf_only": ("sites", _A2.roles("urgent")),
    "a_branch_optional": ("sites", _A2.with_nodes(account={"optional": True})),
    "a_both_optional": ("sites", _A2.with_nodes(account={"optional": True}, urgent={"optional": True})),
}

DUPLICATES: dict[str, tuple[str, Pattern]] = {
    "both_desc": ("threads", parse_path("//user//assistant")),
    "below_desc": ("threads", parse_path("//user//assistant").roles("assistant")),
    "below_child": ("threads", parse_path("//user/assistant").roles("assistant")),
    "page_desc": ("pages", parse_path("//p//b").roles("b")),
    "page_child": ("pages", parse_path("//p/b").roles("b")),
    "page_above": ("pages", parse_path("//b//p").roles("b")),
}

OTHERS: dict[str, tuple[str, Pattern]] = {
    "value_status": ("orders", parse_path("//order[./status]/item").with_nodes(status={"where": lambda: F.col("value") == "F", "where_sql": "{q}.value = 'F'"})),
    "value_range": ("orders", parse_path("//order[./orderdate]/item").with_nodes(orderdate={"where": lambda: F.col("value").between("1995-01-01", "1996-12-31"), "where_sql": "{q}.value BETWEEN '1995-01-01' AND '1996-12-31'"})),
    "value_like": ("sites", parse_path("//nation//order/urgent").with_nodes(nation={"where": lambda: F.col("value").like("%1%"), "where_sql": "{q}.value LIKE '%1%'"})),
    "value_quality": ("texts", parse_path("//doc[./label/quality]/line").with_nodes(quality={"where": lambda: F.col("value") == "0", "where_sql": "{q}.value = '0'"}).roles("doc", "line")),
    "or_branch": ("pages", parse_path("//article[./h1 or .//br]//b").roles("article b")),
    "or_optional": ("sites", parse_path("//customer[./account/credit or .//urgent]").roles("customer")),
    "or_and": ("pages", Pattern(Node("body", "body", children=(Node("nav", "nav", role=NONE), Node("ul", "ul", role=NONE), Node("b", "b", role=NONE), Node("p", "p")), formula=("and", (("or", ("ul", "b")), "nav", "p"))))),
    "optional_item": ("orders", parse_path("//order/item?")),
    "optional_credit": ("sites", parse_path("//customer/account/credit?").roles("customer credit")),
    "optional_nested": ("sites", parse_path("//customer//order?/urgent?")),
    "optional_group": ("sites", parse_path("//customer[./account]//urgent?").roles("customer", "urgent").with_nodes(urgent={"optional": True})),
    "leaf_only": ("pages", NINE["t1"][1].roles("br")),
    "hidden_return": ("pages", parse_path("//article[./h1]/p").roles("h1 p")),
    "return_middle": ("pages", MORE["x_nav"][1].roles("b")),
    "return_ends": ("pages", MORE["x_nav"][1].roles("body p")),
    "group_lists": ("pages", parse_path("//ul[./li]//a").roles("ul", "a")),
    "group_below_tested": ("sites", parse_path("//customer//order/item").roles("customer", "item")),
    "sibling_step": ("pages", Pattern(Node("h1", "h1", children=(Node("p", "p", FOLLOWING),)))),
    "single_node": ("pages", parse_path("//article")),
}
