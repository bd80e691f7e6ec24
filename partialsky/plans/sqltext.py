"""SQL with a closing SKYLINE OF clause, rewritten to the DataFrame form.

    SELECT ... FROM ... WHERE ... SKYLINE OF price MIN, stops MAX, airline PARTIAL :order
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from partialsky.domains.order import PoDomain
from partialsky.operators.static import static_skyline
from partialsky.spec import Attr, SkylineSpec, po, to

_CLAUSE = re.compile(r"^(?P<query>.*?)\bSKYLINE\s+OF\s+(?P<attrs>.+?)\s*;?\s*$", re.IGNORECASE | re.DOTALL)
_ATTR = re.compile(r"^(?P<name>`[^`]+`|\w+)\s+(?:(?P<to>MIN|MAX)|PARTIAL\s+:(?P<order>\w+))$", re.IGNORECASE)


def parse(text: str, orders: dict[str, PoDomain]) -> tuple[str, SkylineSpec]:
    """The query before the clause, and the specification."""
    m = _CLAUSE.match(text.strip())
    if not m:
        raise ValueError("no SKYLINE OF clause at the end")
    attrs: list[Attr] = []
    for part in m["attrs"].split(","):
        a = _ATTR.match(part.strip())
        if not a:
            raise ValueError(f"not an attribute: {part.strip()!r}")
        name = a["name"].strip("`")
        if a["to"]:
            attrs.append(to(name, a["to"].lower()))
        elif a["order"] in orders:
            attrs.append(po(name, orders[a["order"]]))
        else:
            raise ValueError(f"no order named {a['order']!r}")
    return m["query"].strip(), SkylineSpec(attrs)


def sql_skyline(spark: SparkSession, text: str, orders: dict[str, PoDomain] | None = None, strategy: str = "auto", **frames: DataFrame) -> DataFrame:
    """Runs the text; frames are tables by name."""
    query, spec = parse(text, orders or {})
    return static_skyline(spark.sql(query, **frames) if frames else spark.sql(query), spec, strategy)
