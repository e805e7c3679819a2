"""DuckDB SQL for the queries. Written from the definitions: every relation gets a mask over the
workload's keywords, every schema tree that has answers is one join, and covering and irreducible
are conditions on its rows. No engine code is used."""

from __future__ import annotations

TEXTS = {
    "region": ("r_regionkey", "r_name"),
    "nation": ("n_nationkey", "n_name"),
    "supplier": ("s_suppkey", "s_name"),
    "customer": ("c_custkey", "concat_ws(' ', c_name, c_mktsegment)"),
    "orders": ("o_orderkey", "concat_ws(' ', o_orderstatus, o_orderpriority, year(o_orderdate))"),
    "lineitem": ("concat_ws('/', l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT))", "concat_ws(' ', l_returnflag, l_linestatus)"),
    "part": ("p_partkey", "concat_ws(' ', p_name, p_brand, p_type)"),
}
SPLIT = r"string_split_regex(lower({}), '[^\p{{L}}\p{{N}}#_]+')"

#: Schema trees with answers in the workloads: relations, join conditions, leaves.
PART_LINEITEM = "a0.p_partkey = a1.l_partkey"
TREES = {
    "region": (("region",), "", (0,)),
    "supplier": (("supplier",), "", (0,)),
    "nation": (("nation",), "", (0,)),
    "customer": (("customer",), "", (0,)),
    "orders": (("orders",), "", (0,)),
    "part": (("part",), "", (0,)),
    "cn": (("customer", "nation"), "a0.c_nationkey = a1.n_nationkey", (0, 1)),
    "cnr": (("customer", "nation", "region"), "a0.c_nationkey = a1.n_nationkey AND a1.n_regionkey = a2.r_regionkey", (0, 2)),
    "oc": (("orders", "customer"), "a0.o_custkey = a1.c_custkey", (0, 1)),
    "ocn": (("orders", "customer", "nation"), "a0.o_custkey = a1.c_custkey AND a1.c_nationkey = a2.n_nationkey", (0, 2)),
    "oco": (("orders", "customer", "orders"), "a0.o_custkey = a1.c_custkey AND a2.o_custkey = a1.c_custkey AND a0.o_orderkey < a2.o_orderkey", (0, 2)),
    "pls": (("part", "lineitem", "supplier"), f"{PART_LINEITEM} AND a1.l_suppkey = a2.s_suppkey", (0, 2)),
    "plo": (("part", "lineitem", "orders"), f"{PART_LINEITEM} AND a1.l_orderkey = a2.o_orderkey", (0, 2)),
    "plsn": (("part", "lineitem", "supplier", "nation"), f"{PART_LINEITEM} AND a1.l_suppkey = a2.s_suppkey AND a2.s_nationkey = a3.n_nationkey", (0, 3)),
    "ploc": (("part", "lineitem", "orders", "customer"), f"{PART_LINEITEM} AND a1.l_orderkey = a2.o_orderkey AND a2.o_custkey = a3.c_custkey", (0, 3)),
    "nrnc": (("nation", "region", "nation", "customer"), "a0.n_regionkey = a1.r_regionkey AND a2.n_regionkey = a1.r_regionkey AND a0.n_nationkey <> a2.n_nationkey AND a3.c_nationkey = a2.n_nationkey", (0, 3)),
    "ocnc": (("orders", "customer", "nation", "customer"), "a0.o_custkey = a1.c_custkey AND a1.c_nationkey = a2.n_nationkey AND a3.c_nationkey = a2.n_nationkey AND a1.c_custkey <> a3.c_custkey", (0, 3)),
}


def masked(words: list[str], relations) -> str:
    """CTEs k_<relation>: all columns, tid and mask."""
    parts = []
    for r in sorted(set(relations)):
        key, text = TEXTS[r]
        tokens = SPLIT.format(text)
        mask = " + ".join(f"CASE WHEN list_contains(_w, '{w}') THEN {1 << n} ELSE 0 END" for n, w in enumerate(words))
        parts.append(f"k_{r} AS (SELECT *, '{r}:' || ({key}) AS tid, CAST({mask} AS BIGINT) AS mask FROM (SELECT *, {tokens} AS _w FROM {r}))")
    return ",\n".join(parts)


def trees(words: list[str], needs: dict[str, int], names: list[str], project: int | None = None) -> str:
    """SELECTs (keyword, size, answer_id, mask, own) of the named trees for every need; own is the
    id of the query's answer inside (project: the query's mask), for trees that hold just one."""
    parts = []
    for t in names:
        relations, on, leaves = TREES[t]
        n = len(relations)
        source = ", ".join(f"k_{r} a{k}" for k, r in enumerate(relations))
        union = " | ".join(f"a{k}.mask" for k in range(n))
        ids = ", ".join(f"a{k}.tid" for k in range(n))
        for name, need in needs.items():
            tests = [on] if on else []
            tests.append(f"(({union}) & {need}) = {need}")
            if n > 1:
                for leaf in leaves:
                    others = " | ".join(f"a{k}.mask" for k in range(n) if k != leaf)
                    tests.append(f"(a{leaf}.mask & ~({others}) & {need}) <> 0")
            own = ""
            if project is not None:
                own = f", array_to_string(list_sort({_prefix(n, leaves, project)}), '|') AS own"
            parts.append(f"SELECT '{name}' AS keyword, {n} AS size, array_to_string(list_sort([{ids}]), '|') AS answer_id, ({union}) AS mask{own} FROM {source} WHERE {' AND '.join(tests)}")
    return "\nUNION ALL\n".join(parts)


def _prefix(n: int, leaves, q: int) -> str:
    """For chains: the shortest run of nodes that covers q."""
    runs = sorted(((a, b) for a in range(n) for b in range(a, n)), key=lambda r: (r[1] - r[0], r))
    cases = "".join(f" WHEN (({' | '.join(f'a{k}.mask' for k in range(a, b + 1))}) & {q}) = {q} THEN [{', '.join(f'a{k}.tid' for k in range(a, b + 1))}]" for a, b in runs)
    return f"CASE{cases} END"


def workload(words: list[str], query: list[str], choices: list[list[str]], names: list[str], with_query: bool = False, project: bool = False) -> str:
    """WITH clause whose last CTE `t` holds the trees; the query alone has keyword ''."""
    bit = {w: 1 << n for n, w in enumerate(words)}
    q = sum(bit[w] for w in query)
    needs = {"": q} if with_query else {}
    for c in choices:
        m = q
        for w in c:
            m |= bit[w]
        needs["+".join(sorted(c))] = m
    relations = {r for t in names for r in TREES[t][0]}
    return f"WITH {masked(words, relations)},\nt AS (\n{trees(words, needs, names, q if project else None)}\n)"


def level_case(words: list[str], levels: dict[str, int], mask: str = "mask") -> str:
    """Lowest level of all (one-word) choices in a mask."""
    bit = {w: 1 << n for n, w in enumerate(words)}
    tests = "".join(f" WHEN ({mask} & {bit[w]}) <> 0 THEN {n}" for w, n in sorted(levels.items(), key=lambda x: (x[1], x[0])))
    return f"CASE{tests} END"
