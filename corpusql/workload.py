"""The 33 queries over supplier_info, and the ranked constants that fill them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from corpusql.plans.spj import SpjQuery

#: Id, attributes, conditions as (attribute, constant's name).
QUERIES = (
    ("w01", ("supplier",), (("nation", "n_top"),)),
    ("w02", ("supplier", "nation"), (("nation", "n_mid"),)),
    ("w03", ("nation",), (("supplier", "s_top"),)),
    ("w04", ("supplier",), (("customer", "c_top"),)),
    ("w05", ("customer",), (("supplier", "s_rare"),)),
    ("w06", ("supplier",), (("nation", "n_none"),)),
    ("w07", ("*",), (("nation", "n_top"),)),
    ("w08", ("*",), (("nation", "n_mid"),)),
    ("w09", ("*",), (("nation", "n_rare"),)),
    ("w10", ("*",), (("nation", "n_none"),)),
    ("w11", ("supplier", "customer"), (("nation", "n_top"),)),
    ("w12", ("supplier", "customer"), (("nation", "n_mid"),)),
    ("w13", ("supplier", "customer"), (("nation", "n_rare"),)),
    ("w14", ("customer",), (("nation", "n_top"),)),
    ("w15", ("*",), (("customer", "c_top"),)),
    ("w16", ("*",), (("customer", "c_mid"),)),
    ("w17", ("*",), (("customer", "c_rare"),)),
    ("w18", ("*",), (("customer", "c_none"),)),
    ("w19", ("supplier", "nation"), (("customer", "c_top"),)),
    ("w20", ("supplier", "nation"), (("customer", "c_rare"),)),
    ("w21", ("nation",), (("customer", "c_mid"),)),
    ("w22", ("*",), (("supplier", "s_top"),)),
    ("w23", ("*",), (("supplier", "s_none"),)),
    ("w24", ("supplier",), (("nation", "n_top"), ("customer", "c_top"))),
    ("w25", ("*",), ()),
    ("w26", ("supplier", "customer"), ()),
    ("w27", ("supplier", "nation"), ()),
    ("w28", ("supplier",), ()),
    ("w29", ("nation",), ()),
    ("w30", ("customer",), ()),
    ("w31", ("nation", "customer"), ()),
    ("w32", ("customer", "supplier", "nation"), ()),
    ("w33", ("nation",), ()),
)
NONE = {"n_none": "NATION_99", "c_none": "Customer#999999999", "s_none": "Supplier#999999999"}
VIEW = "supplier_info"


def constants(slots: DataFrame, split: int | None = None) -> dict[str, str]:
    """top, mid and rare values by the number of true slots (ties by name); a bounded three per kind."""
    from corpusql.sources.planted import h32

    s = slots.where("kind = 'true'")
    if split is not None:
        s = s.where(F.pmod(h32(F.concat(F.lit("split|"), F.col("doc_id").cast("string"))), F.lit(2)) == split)
    out = dict(NONE)
    for short, col, f in (("n", "value", "loc"), ("c", "value", "acct"), ("s", "supplier", None)):
        part = s.where(F.col("f") == f) if f else s
        ranked = part.groupBy(F.col(col).alias("v")).agg(F.count(F.lit(1)).alias("n"))
        from pyspark.sql import window as W

        order = W.Window.orderBy(F.desc("n"), "v")  # distinct values only
        numbered = ranked.select("v", F.row_number().over(order).alias("r"))
        total = ranked.count()
        at = {"top": 1, "mid": total // 2 + 1, "rare": total}
        got = {r["r"]: r["v"] for r in numbered.where(F.col("r").isin(list(at.values()))).collect()}
        for k, i in at.items():
            out[f"{short}_{k}"] = got.get(i, "")
    return out


def workload(consts: dict[str, str], columns=("supplier", "nation", "customer"), surfaces: dict[str, str] | None = None) -> list[SpjQuery]:
    """The queries with constants filled in; surfaces maps supplier names to the form that cleaning yields."""
    out = []
    for name, select, where in QUERIES:
        filled = tuple((a, consts[c]) for a, c in where)
        if surfaces:
            filled = tuple((a, surfaces.get(t, t) if a == columns[0] else t) for a, t in filled)
        out.append(SpjQuery(VIEW, columns if select == ("*",) else select, filled, name == "w33", name))
    return out


#: DuckDB twin of constants over both splits, as one-row tables after SQL_PLANTED.
SQL_CONSTANTS = """,
ranked AS (
  SELECT 'n' AS short, value AS v, count(*) AS n FROM slots WHERE kind = 'true' AND f = 'loc' GROUP BY value
  UNION ALL SELECT 'c', value, count(*) FROM slots WHERE kind = 'true' AND f = 'acct' GROUP BY value
  UNION ALL SELECT 's', supplier, count(*) FROM slots WHERE kind = 'true' GROUP BY supplier),
numbered AS (SELECT short, v, row_number() OVER (PARTITION BY short ORDER BY n DESC, v) AS r, count(*) OVER (PARTITION BY short) AS total FROM ranked),
consts AS (SELECT short || '_top' AS name, v FROM numbered WHERE r = 1
  UNION ALL SELECT short || '_mid', v FROM numbered WHERE r = total // 2 + 1
  UNION ALL SELECT short || '_rare', v FROM numbered WHERE r = total
  UNION ALL SELECT 'n_none', 'NATION_99' UNION ALL SELECT 'c_none', 'Customer#999999999' UNION ALL SELECT 's_none', 'Supplier#999999999')
"""


def sql_query(select, where, distinct: bool) -> str:
    """DuckDB text of one workload query on the ideal view."""
    cols = "supplier, nation, customer" if select == ("*",) else ", ".join(select)
    conds = " AND ".join(f"{a} = (SELECT v FROM consts WHERE name = '{c}')" for a, c in where)
    used = {*(("supplier", "nation", "customer") if select == ("*",) else select), *(a for a, _ in where)}
    need = [c for c in ("nation", "customer") if c in used]
    # Only the needed relations are joined, as in the engine.
    frm = "ideal" if len(need) != 1 else f"(SELECT DISTINCT supplier, {need[0]} FROM ideal WHERE {need[0]} IS NOT NULL)"
    return f"SELECT {'DISTINCT ' if distinct else ''}{cols} FROM {frm}" + (f" WHERE {conds}" if conds else "")
