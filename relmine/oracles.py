"""DuckDB statements that derive every registered result from the base tables alone."""

from __future__ import annotations

_PART = """
    t as (select distinct l_orderkey as tid, 'P:' || l_partkey as item from lineitem),
    tax as (
        select 'N:' || p_name as parent, 'P:' || p_partkey as child from part
        union select 'B:' || p_brand, 'P:' || p_partkey from part
        union select 'T:' || p_type, 'P:' || p_partkey from part
        union select 'A:' || split_part(p_name, ' ', 1), 'N:' || p_name from part
        union select 'O:' || split_part(p_name, ' ', 2), 'N:' || p_name from part
        union select 'G:' || (length(split_part(p_name, ' ', 1)) % 3), 'A:' || split_part(p_name, ' ', 1) from part
        union select 'G:' || (length(split_part(p_name, ' ', 2)) % 3), 'O:' || split_part(p_name, ' ', 2) from part)"""
_TRIE = (
    """
    t as (select distinct l_orderkey as tid, 'L0:' || l_partkey as item from lineitem),
    tax as ("""
    + " union ".join(f"select 'L{i + 1}:' || (p_partkey // {3 ** (i + 1)}) as parent, 'L{i}:' || (p_partkey // {3**i}) as child from part" for i in range(7))
    + ")"
)
_GEO = """
    t as (select distinct l_orderkey as tid, 'S:' || l_suppkey as item from lineitem),
    tax as (
        select 'N:' || n_name as parent, 'S:' || s_suppkey as child from supplier join nation on s_nationkey = n_nationkey
        union select 'R:' || r_name, 'N:' || n_name from nation join region on n_regionkey = r_regionkey)"""
_DOCS = r"""
    t as (
        select distinct doc_id as tid, 'W:' || w as item
        from (select doc_id, unnest(regexp_split_to_array(lower(text), '[^\p{L}]+')) as w from documents) where w <> ''),
    tax as (select distinct 'I:' || substr(item, 3, 1) as parent, item as child from t)"""
BASE = {"part": _PART, "trie": _TRIE, "geo": _GEO, "docs": _DOCS}
_CLOSE = """
    anc as (
        select parent as ancestor, child as descendant from tax
        union
        select a.ancestor, x.child from anc a join tax x on a.descendant = x.parent),
    tstar as (select tid, item from t union select t.tid, ancestor from t join anc on item = descendant)"""
_LEVELS = """
    bound as (select count(distinct tid) * {pct} // 100 as minsup from t),
    f1 as (select item, count(*) as support from tstar group by item having count(*) > (select minsup from bound)),
    kin as (select least(ancestor, descendant) as i1, greatest(ancestor, descendant) as i2 from anc),
    frequent_rows as (select tid, item from tstar semi join f1 using (item)),
    f2 as (
        select a.item as i1, b.item as i2, count(*) as support
        from frequent_rows a join frequent_rows b on a.tid = b.tid and a.item < b.item
        where (a.item, b.item) not in (select (i1, i2) from kin)
        group by 1, 2 having count(*) > (select minsup from bound))"""


def _set_level(k: int) -> str:
    """CTEs of the candidates and frequent sets of size k from the frequent sets of size k - 1."""
    cols = lambda places, t="": ", ".join(f"{t}i{j}" for j in places)
    last = k - 1
    same = " and ".join(f"a.i{j} = b.i{j}" for j in range(1, last))
    new = [f"a.i{j}" for j in range(1, k)] + [f"b.i{last}"]
    parts = " and ".join(f"({', '.join(new[:j] + new[j + 1 :])}) in (select ({cols(range(1, k))}) from f{last})" for j in range(k - 2))
    joins = " ".join(f"join frequent_rows x{j} on x{j}.item = i{j}" + (f" and x{j}.tid = x1.tid" if j > 1 else "") for j in range(1, k + 1))
    groups = ", ".join(str(j) for j in range(1, k + 1))
    return f"""
    c{k} as (
        select {cols(range(1, k), "a.")}, b.i{last} as i{k} from f{last} a join f{last} b on {same} and a.i{last} < b.i{last}
        where {parts}),
    f{k} as (
        select {cols(range(1, k + 1))}, count(*) as support from c{k} {joins}
        group by {groups} having count(*) > (select minsup from bound))"""


def base(name: str, select: str, closed: bool = True) -> str:
    return f"with recursive {BASE[name]}{',' + _CLOSE if closed else ''} {select}"


def levels(name: str, pct: int, select: str, upto: int = 3) -> str:
    grown = "".join("," + _set_level(k) for k in range(3, upto + 1))
    return f"with recursive {BASE[name]},{_CLOSE},{_LEVELS.format(pct=pct)}{grown} {select}"


#: Sizes that statements of whole runs derive; the last level is empty on the tables they are compared on.
DEPTH = 6


def all_sets(upto: int = DEPTH) -> str:
    """Rows (k, pattern, support) of all sizes."""
    parts = ["select 1::integer as k, item as pattern, support from f1"]
    parts += [f"select {k}, {" || '|' || ".join(f'i{j}' for j in range(1, k + 1))}, support from f{k}" for k in range(2, upto + 1)]
    return " union all ".join(parts)


def listed_sets(upto: int = DEPTH) -> str:
    """A CTE body with rows (s, support): all frequent sets as lists."""
    return " union all ".join(["select [item] as s, support from f1", *(f"select [{', '.join(f'i{j}' for j in range(1, k + 1))}], support from f{k}" for k in range(2, upto + 1))])


_ORDERS = """
    d as (
        select distinct o_custkey as sid, datediff('day', date '1995-01-01', o_orderdate::date)::bigint as time, {item} as item
        from orders join lineitem on o_orderkey = l_orderkey join part on l_partkey = p_partkey)"""
SEQ = {
    "type": _ORDERS.format(item="p_type"),
    "brand": _ORDERS.format(item="p_brand"),
    "noun": _ORDERS.format(item="split_part(p_name, ' ', 2)"),
    "kinds": """
    turns as (select distinct conv_id as sid, turn::bigint as time, role as item from conversations),
    d as (select sid, time, item from turns union select sid, time, 'K:' || (length(item) % 2) from turns)""",
    "events": " d as (select distinct user_id as sid, epoch(date_trunc('second', ts))::bigint as time, event_type as item from events)",
    "dialogue": " d as (select distinct conv_id as sid, turn::bigint as time, role as item from conversations)",
}


def _seq_level(k: int, test, free: bool) -> str:
    """CTEs of the joined, pruned and frequent patterns of k items; a pattern is its items i and steps s (0 same element, 1 next)."""
    last = k - 1
    tail = [f"a.i{j}" for j in range(2, k)] + [f"a.s{j}" for j in range(2, last)]
    head = [f"b.i{j}" for j in range(1, last)] + [f"b.s{j}" for j in range(1, last - 1)]
    on = " and ".join(f"{x} = {y}" for x, y in zip(tail, head, strict=True))
    columns = [f"a.i{j}" for j in range(1, k)] + [f"b.i{last} as i{k}"] + [f"a.s{j}" for j in range(1, last)] + [f"b.s{last - 1} as s{last}"]
    names = [f"i{j}" for j in range(1, k + 1)] + [f"s{j}" for j in range(1, k)]
    kept = []
    for j in range(2, k):  # the pattern without place j, where it may be dropped
        items = [f"j.i{x}" for x in range(1, k + 1) if x != j]
        steps = [f"j.s{x}" for x in range(1, j - 1)] + [f"least(j.s{j - 1} + j.s{j}, 1)"] + [f"j.s{x}" for x in range(j + 1, k)]
        part = [f"p.i{x + 1} = {c}" for x, c in enumerate(items)] + [f"p.s{x + 1} = {c}" for x, c in enumerate(steps)]
        there = f"exists (select 1 from f{last} p where {' and '.join(part)})"
        kept.append(there if free else f"(not (j.s{j - 1} = 0 or j.s{j} = 0) or {there})")
    rows = " ".join(f"join d x{j} on x{j}.item = i{j}" + (f" and x{j}.sid = x1.sid" if j > 1 else "") for j in range(1, k + 1))
    tests = " and ".join(test(" + ".join(f"s{x}" for x in range(i, j)), f"x{i}", f"x{j}") for j in range(2, k + 1) for i in range(1, j))
    return f"""
    joined{k} as (select {", ".join(columns)} from f{last} a join f{last} b on {on}),
    c{k} as (select * from joined{k} j where {" and ".join(kept)}),
    f{k} as (
        select {", ".join(names)}, count(distinct x1.sid) as support from c{k} {rows}
        where {tests} group by all having count(distinct x1.sid) > (select minsup from bound))"""


def seq(name: str, pct: int, window: int, min_gap: int, max_gap: int | None, select: str, upto: int = 3) -> str:
    """CTEs d, f1, c2, f2 and joined, c, f of each further size."""
    near = lambda a, b: f"({b}.time - {a}.time > {min_gap}" + (f" and {b}.time - {a}.time <= {max_gap})" if max_gap is not None else ")")
    test = lambda step, a, b: f"case {step} when 0 then abs({b}.time - {a}.time) <= {window} when 1 then {near(a, b)} else true end"
    grown = "".join("," + _seq_level(k, test, max_gap is None) for k in range(3, upto + 1))
    return f"""with {SEQ[name]},
    bound as (select count(distinct sid) * {pct} // 100 as minsup from d),
    f1 as (select item, count(distinct sid) as support from d group by item having count(distinct sid) > (select minsup from bound)),
    c2 as (
        select a.item as i1, b.item as i2, 1 as s1 from f1 a, f1 b
        union all select a.item, b.item, 0 from f1 a, f1 b where a.item < b.item),
    f2 as (
        select i1, i2, s1, count(distinct x.sid) as support from c2 join d x on x.item = i1 join d y on y.item = i2 and y.sid = x.sid
        where {test("s1", "x", "y")} group by 1, 2, 3 having count(distinct x.sid) > (select minsup from bound)){grown}
    {select}"""


SEQ2 = "select i1 as item1, 1::integer as eno1, i2 as item2, (1 + s1)::integer as eno2, support from f2"
SEQ3 = "select i1 as item1, 1::integer as eno1, i2 as item2, (1 + s1)::integer as eno2, i3 as item3, (1 + s1 + s2)::integer as eno3, support from f3"


def all_sequences(upto: int) -> str:
    """Rows (k, pattern, support) of all sizes; items by ',' inside an element and '|' between elements."""
    parts = ["select 1::integer as k, item as pattern, support from f1"]
    for k in range(2, upto + 1):
        spelled = "i1" + "".join(f" || case s{j} when 0 then ',' else '|' end || i{j + 1}" for j in range(1, k))
        parts.append(f"select {k}, {spelled}, support from f{k}")
    return " union all ".join(parts)


def wide_sequences(upto: int) -> str:
    """Rows item1, eno1, ..., len, support of all sizes, padded with nulls to ``upto`` items."""
    parts = []
    for k in range(1, upto + 1):
        own = [c for j in range(1, upto + 1) for c in ((f"{'item' if k == 1 else f'i{j}'} as item{j}", f"(1{''.join(f' + s{x}' for x in range(1, j))})::varchar as eno{j}") if j <= k else (f"null::varchar as item{j}", f"null::varchar as eno{j}"))]
        parts.append(f"select {', '.join(own)}, {k}::integer as len, support from f{k}")
    return " union all ".join(parts)
