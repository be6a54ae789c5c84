"""Standard SQL for the mining results, to be compared with another engine."""

from __future__ import annotations

from itertools import combinations


def item_sql(attr: str) -> str:
    return f"'{attr}=' || CAST({attr} AS VARCHAR)"


def itemsets_sql(view: str, attrs: list[str], share: str, max_size: int | None = None, columns: str = "itemset, size, support") -> str:
    """Frequent itemsets by grouping sets; ``share`` is a decimal literal of the rows, or a count where it ends in ``rows``."""
    n = len(attrs)
    if max_size is None or max_size >= n:
        grouping = f"CUBE ({', '.join(attrs)})"
    else:
        sets = ["(" + ", ".join(c) + ")" for k in range(1, max_size + 1) for c in combinations(attrs, k)]
        grouping = f"GROUPING SETS ({', '.join(sets)})"
    key = ", ".join(f"CASE WHEN GROUPING({a}) = 0 THEN {item_sql(a)} END" for a in attrs)
    size = " + ".join(f"(1 - GROUPING({a}))" for a in attrs)
    nulls = " AND ".join(f"(GROUPING({a}) = 1 OR {a} IS NOT NULL)" for a in attrs)
    least = share.removesuffix("rows") if share.endswith("rows") else f"{share} * (SELECT count(*) FROM base)"
    return f"""WITH base AS ({view}),
found AS (SELECT concat_ws('|', {key}) AS itemset, CAST({size} AS INT) AS size, CAST(count(*) AS BIGINT) AS support
  FROM base GROUP BY {grouping} HAVING count(*) >= {least} AND {size} >= 1 AND {nulls})
SELECT {columns} FROM found"""


def rules_sql(found: str, share: str, consequent: str = "any", strict: bool = False, columns: str = "antecedent, consequent, support, antecedent_support, confidence") -> str:
    """Rules over an itemsets query."""
    masks = "range(1, (1 << len(items)) - 1)" if consequent == "any" else "list_transform(range(0, len(items)), lambda i: (1 << len(items)) - 1 - (1 << i))"
    return f"""WITH f AS MATERIALIZED ({found}), s AS (SELECT string_split(itemset, '|') AS items, support FROM f WHERE size >= 2),
m AS (SELECT items, support, unnest({masks}) AS mask FROM s),
r AS (SELECT array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) & 1 = 1), '|') AS antecedent,
  array_to_string(list_filter(items, lambda x, i: (mask >> (i - 1)) & 1 = 0), '|') AS consequent, support FROM m),
j AS (SELECT antecedent, consequent, r.support, f.support AS antecedent_support, round(r.support / f.support, 6) AS confidence
  FROM r JOIN f ON f.itemset = antecedent WHERE r.support {'>' if strict else '>='} {share} * f.support)
SELECT {columns} FROM j"""
