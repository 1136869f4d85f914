"""Workload rules R1 to R20 over the trade graph, and families of rules that share parts of their stars."""

from __future__ import annotations

from ..rules.rule import Rule, parse_rule
from ..rules.special import cfd, denial, matching_dep

TEXTS = [
    "R1: customer[nation >customer_nation nation.n_nationkey, region >customer_nation nation >in_region region.r_regionkey] ~ customer[nation >customer_nation nation.n_nationkey, region >customer_nation nation >in_region region.r_regionkey] : l.nation=r.nation -> l.region=r.region",
    "R2: lineitem[orderkey=l_orderkey, shipdate=l_shipdate] ~ orders[orderkey=o_orderkey, orderdate=o_orderdate] : l.orderkey=r.orderkey -> l.shipdate>=r.orderdate",
    "R3: lineitem[orderkey=l_orderkey, linenumber=l_linenumber] ~ lineitem[orderkey=l_orderkey, linenumber=l_linenumber] : l.orderkey=r.orderkey & l.linenumber=r.linenumber -> l.id=r.id",
    "R4: part[name, brand, type] ~ part[name, brand, type] : l.name=r.name & l.brand=r.brand & l.type=r.type -> l.id=r.id",
    "R5: part[name, brand, type] ~ part[name, brand, type] : l.name=r.name & l.brand=r.brand -> l.type=r.type",
    "R6: part[name, brand, type, size] ~ part[name, brand, type, size] : l.brand=r.brand & l.type=r.type & l.size=r.size & jaccard(l.name,r.name)>=0.3 -> l.id=r.id",
    "R7: part[sup <of_part lineitem >from_supplier supplier.s_suppkey, brand, type] ~ part[sup <of_part lineitem >from_supplier supplier.s_suppkey, brand, type] : l.sup=r.sup & l.brand=r.brand & r.type='PROMO' -> l.type='PROMO'",
    "R8: documents[text, lang] ~ documents[text, lang] : l.text=r.text -> l.lang=r.lang",
    "R8b: documents[text, source] ~ documents[text, source] : l.text=r.text -> l.source=r.source",
    "R9: documents[words=tokens, lang] ~ documents[words=tokens, lang] : token_jaccard(l.words,r.words)>=0.8 & l.lang=r.lang -> l.id=r.id",
    "R10: documents[text, quality <labelled labels.quality] ~ documents[text, quality <labelled labels.quality] : l.text=r.text -> l.quality=r.quality",
    "R11: customer[nation=c_nationkey, region >customer_nation nation.n_regionkey] ~ supplier[nation=s_nationkey, region >supplier_nation nation.n_regionkey] : l.nation=r.nation -> l.region=r.region",
    "R12: lineitem[orderkey=l_orderkey, linestatus=l_linestatus] ~ orders[orderkey=o_orderkey, status=o_orderstatus] : l.orderkey=r.orderkey & r.status='F' -> l.linestatus='F'",
    "R13: events[user=user_id, kind=event_type, ts] ~ events[user=user_id, kind=event_type, ts] : l.user=r.user & l.kind='purchase' & r.kind='signup' -> l.ts>=r.ts",
    "R14: pages[title, lang=page_lang] ~ pages[title, lang=page_lang] : l.title=r.title -> l.lang=r.lang",
    "R14b: pages[title, host] ~ pages[title, host] : l.title=r.title & l.host=r.host -> l.id=r.id",
    "R15: embeddings[vec=embedding, label] ~ embeddings[vec=embedding, label] : cosine(l.vec,r.vec)>=0.4 -> l.label=r.label",
    "R16: conversations[conv=conv_id, role, turn] ~ conversations[conv=conv_id, role, turn] : l.conv=r.conv & l.role='system' -> l.turn<=r.turn",
    "R17: customer[part <placed_by orders <in_order lineitem.l_partkey, segment=c_mktsegment, nation=c_nationkey] ~ customer[part <placed_by orders <in_order lineitem.l_partkey, segment=c_mktsegment, nation=c_nationkey] : l.part=r.part & l.segment=r.segment -> l.nation=r.nation",
    "R18: documents[text, lang] ~ benchmark[text] : contains(l.text,r.text)>=1 -> l.lang='en'",
    "R20a: supplier[acctbal, nation=s_nationkey, region >supplier_nation nation.n_regionkey] ~ customer[acctbal, nation=c_nationkey, region >customer_nation nation.n_regionkey] : l.acctbal<r.acctbal & l.nation=r.nation -> l.region=r.region",
    "R20b: supplier[acctbal, region >supplier_nation nation.n_regionkey] ~ customer[acctbal, region >customer_nation nation.n_regionkey] : l.acctbal<r.acctbal -> l.region=r.region",
]


def rules() -> dict[str, Rule]:
    found = {r.name: r for r in map(parse_rule, TEXTS)}
    found["R19fd"] = cfd("R19fd", "part", ["p_name"], "p_type", {"p_brand": "Brand#1"})
    found["R19denial"] = denial("R19denial", "orders", [("o_custkey", "=", "o_custkey"), ("o_orderdate", "=", "o_orderdate"), ("o_orderstatus", "!=", "o_orderstatus")])
    found["R19md"] = matching_dep("R19md", "customer", [("jaccard", "c_name", 0.3)], ["c_mktsegment", "c_nationkey"])
    return found


RULES = rules()
FAMILIES = {"FAM-part": ["R4", "R5", "R6", "R7"], "FAM-cust": ["R1", "R11", "R17"], "FAM-line": ["R2", "R3", "R12"]}


def hundred(n: int = 100) -> list[Rule]:
    """n generated rules over part, customer and orders: key subsets of growing size, each with every consequence left."""
    from itertools import combinations

    from ..rules.rule import Arm, Cross, Rule, Star, Unary

    columns = {
        "part": ["p_name", "p_brand", "p_type", "p_size"], "customer": ["c_mktsegment", "c_nationkey", "c_name"],
        "orders": ["o_custkey", "o_orderstatus", "o_orderpriority", "o_orderdate"],
    }
    constants = {"part": ("p_type", ["PROMO", "STANDARD", "ECONOMY", "SMALL", "MEDIUM", "LARGE"]), "customer": ("c_mktsegment", ["BUILDING", "MACHINERY", "AUTOMOBILE", "HOUSEHOLD", "FURNITURE"]), "orders": ("o_orderstatus", ["F", "O", "P"])}
    out = []
    selective = {"part": {"p_name"}, "customer": {"c_name"}, "orders": {"o_custkey"}}
    for size in (1, 2, 3):
        for label, names in columns.items():
            for keys in combinations(names, size):
                if not selective[label] & set(keys):
                    continue
                for target in [n for n in names if n not in keys]:
                    star = Star(label, tuple(Arm.value(c) for c in (*keys, target)))
                    when = tuple(Cross(c, "=", c) for c in keys)
                    out.append(Rule(f"G{len(out)}", star, star, when, Cross(target, "=", target)))
                    column, values = constants[label]
                    for v in values:
                        if column not in (*keys, target):
                            wide = Star(label, (*star.arms, Arm.value(column)))
                            out.append(Rule(f"G{len(out)}", wide, wide, (*when, Unary("l", column, "=", v)), Cross(target, "=", target)))
                            out.append(Rule(f"G{len(out)}", wide, wide, (*when, Unary("l", column, "=", v), Unary("r", column, "=", v)), Cross(target, "=", target)))
    return out[:n]


_SUP, _ITEM = "sup <of_part lineitem >from_supplier supplier.s_suppkey", "item <in_order lineitem.l_partkey"
_BOUGHT = "item <placed_by orders <in_order lineitem.l_partkey"
_NATION = "region >customer_nation nation.n_regionkey"
#: Of each label: arms by name, keys of a precondition, consequences, the arm of a constant and its values.
RICH = {
    "part": (
        {"sup": _SUP, "name": "name", "brand": "brand", "type": "type", "size": "size"},
        [("name", "sup"), ("brand", "size", "sup"), ("brand", "type", "sup"), ("type", "size", "brand", "sup"), ("name", "brand", "sup"), ("name", "size", "sup")], ["type", "brand", "size"],
        ("type", ["PROMO", "STANDARD", "ECONOMY", "SMALL", "MEDIUM", "LARGE"])),
    "customer": (
        {"item": _BOUGHT, "region": _NATION, "segment": "segment=c_mktsegment", "nation": "nation=c_nationkey"},
        [("nation", "item"), ("region", "segment", "item"), ("nation", "segment", "item")], ["region", "segment", "nation"],
        ("segment", ["BUILDING", "MACHINERY", "AUTOMOBILE", "HOUSEHOLD", "FURNITURE"])),
    "orders": (
        {"item": _ITEM, "nation": "nation >placed_by customer.c_nationkey", "cust": "cust=o_custkey", "status": "status=o_orderstatus", "priority": "priority=o_orderpriority"},
        [("cust", "item"), ("nation", "item"), ("nation", "priority", "item"), ("cust", "priority", "item")], ["status", "priority", "nation"],
        ("status", ["F", "O", "P"])),
}


def star_specs(n: int = 100) -> list[tuple[str, tuple[str, ...], str, str | None, bool]]:
    """(label, keys, consequence, constant, whether both sides hold it) of the first n star rules, labels in turn."""
    from itertools import chain, zip_longest

    by_label = []
    for label, (_, keys, targets, (column, values)) in RICH.items():
        plain = [(label, k, t, None, False) for k in keys for t in targets if t not in k]
        by_label.append(plain + [(label, k, t, v, both) for _, k, t, _, _ in plain if column not in (*k, t) for v in values for both in (False, True)])
    return [s for s in chain(*zip_longest(*by_label)) if s][:n]


def star_rules(n: int = 100) -> list[Rule]:
    """Up to n generated rules whose stars have paths of one to three edges, one of them with many leaves."""
    out = []
    for i, (label, keys, target, constant, both) in enumerate(star_specs(n)):
        arms, column = RICH[label][0], RICH[label][3][0]
        names = [*keys, target] + ([column] if constant else [])
        star = f"{label}[{', '.join(arms[a] for a in names)}]"
        when = [f"l.{k}=r.{k}" for k in keys]
        if constant:
            when += [f"{side}.{column}='{constant}'" for side in ("lr" if both else "l")]
        out.append(parse_rule(f"S{i}: {star} ~ {star} : {' & '.join(when)} -> l.{target}=r.{target}"))
    return out
