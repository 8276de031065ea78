"""SQL of the registered queries, written on its own: trees and cuts are enumerated here by bit masks and lists."""

from __future__ import annotations

from itertools import product

CLS = "case when ((c_nationkey + floor(c_acctbal / 1000) + 1) % 2 = 1) <> ((c_custkey * 2654435761) % 100 < 15) then 1 else 0 end"
CUST = f"""cust as (
  select c_custkey id, n_name nation0, r_name region, n_nationkey nk, r_regionkey rk, cast(floor(c_acctbal / 1000) as int) b, c_mktsegment sa, {CLS} cls
  from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey where floor(c_acctbal / 1000) between -1 and 9)"""
TWO = "case when b = 9 then '9' else '[' || (b - (b + 1) % 2) || ',' || (b - (b + 1) % 2 + 1) || ']' end"
#: Rows, block histogram, block totals, exact kept rows under a threshold of one quarter, at the fixed cut.
FIXED = f"""with {CUST}, c as (select id, region nation, {TWO} balance, b, sa, cls from cust),
h as (select nation, balance, sa, count(*) n_i from c group by all), t as (select nation, balance, cast(sum(n_i) as bigint) n from h group by all),
x as (select nation, balance, n, unnest(range(0, n + 1)) x from t),
k as (select nation, balance, max(x) k from (select x.nation, x.balance, x.x, sum(least(n_i, x.x // 4)) s from x join h using (nation, balance) group by all) where s >= x group by all),
v as (select h.*, n, 4 * n_i > n bad, least(n_i, k // 4) kept, bool_or(4 * n_i > n) over (partition by h.nation, h.balance) any_bad from h join t using (nation, balance) join k using (nation, balance)),
"""
LEFT = {
    "none": "n_i", "blank_violators": "case when bad then 0 else n_i end", "blank_all": "case when any_bad then 0 else n_i end",
    "drop_all": "case when any_bad then 0 else n_i end", "drop_minimum": "case when any_bad then kept else n_i end",
}


def fixed(query: str) -> str:
    return FIXED.rstrip().rstrip(",") + "\n" + query


def suppress(scheme: str) -> str:
    return fixed(f"select nation, balance, any_value(n) n, cast(sum(n_i - ({LEFT[scheme]})) as bigint) n_suppressed from v group by nation, balance")


RANKED = FIXED + """
m as (select nation, balance, case when sum(cls) > count(*) - sum(cls) then 1 else 0 end major from c group by all),
r as (select c.*, any_bad, bad, case when any_bad then kept else n_i end kept_n, row_number() over (partition by c.nation, c.balance, c.sa order by case when c.cls = major then 0 else 1 end, c.cls desc, c.id desc) place
  from c join m using (nation, balance) join v using (nation, balance, sa))"""


def published(scheme: str) -> str:
    blank = {"blank_violators": "bad", "blank_all": "any_bad"}.get(scheme, "false")
    where = {"drop_all": "not any_bad", "drop_minimum": "place <= kept_n"}.get(scheme, "true")
    return RANKED + f" select id, nation, balance, case when not ({blank}) then sa end sa, {blank} sa_blanked, cls from r where {where}"


# --- costs, over any set of blocks ---------------------------------------------------------------------------------


def costs(metric: str, scheme: str, parts: int, key: str, source: str, rows: str, attributes: int, scale: int, above: str = "") -> str:
    """CTEs up to `cost`: key.., n, gone, gen, supp, bad. `source` has key.., w (LOSS of a row), sa, cls, n. `above` says
    when a value is above its threshold, if that is not 1/parts."""
    above = above or f"{parts} * n_i > nn"
    keep = scheme == "drop_minimum"
    blank = scheme.startswith("blank")
    out = f"""
hh as (select {key}, any_value(w) w, sa, sum(n) n_i, sum(case when cls = 0 then n else 0 end) n0 from {source} group by {key}, sa),
tt as (select {key}, any_value(w) w, sum(n_i) n, sum(n0) n0, bool_or({above}) bad, sum(case when {above} then n_i else 0 end) over_rows
  from (select *, sum(n_i) over (partition by {key}) nn from hh) group by {key}),"""
    gone = {"none": "0", "blank_violators": "over_rows", "blank_all": "case when bad then n else 0 end", "drop_all": "case when bad then n else 0 end", "drop_minimum": "gone0"}[scheme]
    source_t = "tt"
    if keep:
        out += f"""
xx as (select {key}, unnest(range(0, cast(n as bigint) + 1)) x from tt where bad),
kk as (select {key}, max(x) k from (select {key}, x, sum(least(n_i, x // {parts})) s from xx join hh using ({key}) group by all) where s >= x group by {key}),
dd as (select {key}, n_i, n0, n_i - least(n_i, k // {parts}) d, t0 from hh join kk using ({key}) join (select {key}, n0 * 2 >= n t0 from tt) using ({key})),
ff as (select {key}, sum(d) gone0,
    sum(case when t0 then n0 - greatest(0, d - (n_i - n0)) else greatest(0, n0 - d) end) left0,
    sum(case when t0 then greatest(0, n_i - n0 - d) else n_i - n0 - greatest(0, d - n0) end) left1 from dd group by {key}),
uu as (select tt.*, coalesce(gone0, 0) gone0, coalesce(left0, n0) left0, coalesce(left1, n - n0) left1 from tt left join ff using ({key})),"""
        source_t = "uu"
    if metric == "loss":
        gen = "n * w" if blank else f"(n - ({gone})) * w"
        supp = f"({gone}) * {attributes * scale * (1 if blank else 2)}"
    elif metric == "discern":
        gen, supp = f"(n - ({gone})) * (n - ({gone}))", f"({gone}) * {rows}"
    else:
        largest = "greatest(left0, left1)" if keep else f"case when n - ({gone}) = 0 then 0 else greatest(n0, n - n0) end"
        gen, supp = f"n - ({gone}) - {largest}", gone
    return out + f"""
cost as (select {key}, n, {gone} gone, {gen} gen, {supp} supp, bad from {source_t})"""


def cost_cust(metric: str, scheme: str) -> str:
    weight = "20 + case when balance = '9' then 0 else 12 end"
    body = costs(metric, scheme, 4, "nation, balance", "src", "(select count(*) from cust)", 2, 120)
    total = "case when not bool_or(bad) then cast(sum(gen + supp) as bigint) end" if scheme == "none" else "cast(sum(gen + supp) as bigint)"
    return f"""with {CUST}, c as (select region nation, {TWO} balance, sa, cls from cust), src as (select nation, balance, {weight} w, sa, cls, count(*) n from c group by all),{body}
select {total} total, cast(sum(gen) as bigint) gen, cast(sum(supp) as bigint) supp, count(*) n_blocks, cast(sum(gone) as bigint) n_suppressed from cost"""


def options(lo: int, hi: int) -> list[list[tuple[int, int]]]:
    """Cuts of one balance range: itself, or its pairs, each whole or split."""
    pairs = [(a, min(a + 1, hi)) for a in range(lo, hi + 1, 2)]
    each = [[[p]] if p[0] == p[1] else [[p], [(p[0], p[0]), (p[1], p[1])]] for p in pairs]
    return [[(lo, hi)], *([x for part in choice for x in part] for choice in product(*each))]


def balance_cuts() -> str:
    cuts = [[(-1, 9)], *([x for part in choice for x in part] for choice in product(options(-1, 2), options(3, 6), options(7, 9)))]
    return ", ".join(f"({i}, {b}, {lo * 100 + hi}, {(hi - lo) * 12})" for i, cut in enumerate(cuts) for lo, hi in cut for b in range(lo, hi + 1))


CUTS = f"""nc(c1, nk, g1, w1) as (
  select 0, n_nationkey, -1, 120 from nation union all
  select 1 + m, n_nationkey, case when (m >> n_regionkey) & 1 = 1 then n_nationkey else 100 + n_regionkey end, case when (m >> n_regionkey) & 1 = 1 then 0 else 20 end
  from nation, (select unnest(range(0, 32)) m)),
bc(c2, b, g2, w2) as (values {balance_cuts()})"""


def all_cuts(metric: str, scheme: str, parts: int) -> str:
    """CTEs up to `totals`: the cost of each allowed cut of CUST."""
    body = costs(metric, scheme, parts, "c1, c2, g1, g2", "src", "(select count(*) from cust)", 2, 120)
    having = "having not bool_or(bad)" if scheme == "none" else ""
    return f"""with {CUST}, {CUTS}, cells as (select nk, b, sa, cls, count(*) n from cust group by all),
src as (select c1, c2, g1, g2, any_value(w1 + w2) w, sa, cls, sum(n) n from cells join nc using (nk) join bc using (b) group by c1, c2, g1, g2, sa, cls),{body},
totals as (select c1, c2, cast(sum(gen + supp) as bigint) cost from cost group by c1, c2 {having})"""


def optimum(metric: str, scheme: str, parts: int) -> str:
    return all_cuts(metric, scheme, parts) + "\nselect min(cost) cost from totals having min(cost) is not null"


def top(metric: str, scheme: str, n: int, place: bool) -> str:
    body = all_cuts(metric, scheme, 3)
    if place:
        return body + f"\nselect row_number() over (order by cost) place, cost from totals order by cost limit {n}"
    return body + f"\nselect cost from totals order by cost limit {n}"


def ranged(name: str, number: int, n: int, width: int, scale: int) -> str:
    """A CTE name(c, leaf, g, w): all cuts c of a tree with n leaves in ranges of `width` below its root. In each, leaf
    has the label g and loses w / scale: the root, or its range unless the cut's bit for the range splits it."""
    rows, bit = [], 0
    for lo in range(0, n, width):
        hi = min(n, lo + width) - 1
        rows += [f"({leaf}, {1000 + lo}, {bit if hi > lo else -1}, {(hi - lo) * scale // (n - 1)})" for leaf in range(lo, hi + 1)]
        bit += hi > lo
    split = "bit < 0 or (m >> greatest(bit, 0)) & 1 = 1"
    return f"""{name}0(leaf, r, bit, wr) as (values {", ".join(rows)}),
{name}(c{number}, leaf{number}, g{number}, w{number}) as (select 0, leaf, -1, {scale} from {name}0 union all
  select 1 + m, leaf, case when {split} then leaf else r end, case when {split} then 0 else wr end from {name}0, (select unnest(range(0, {1 << bit})) m))"""


def over_cuts(base: str, trees: list[tuple[str, int, int]], scale: int, metric: str, scheme: str, parts: int, above: str = "", also: str = "") -> str:
    """CTEs up to `totals`: the cost of each allowed cut. `base` ends in a CTE `cells` of leaf1.., sa, cls, n, and the
    column `also`, by which tables are apart."""
    numbers = range(1, len(trees) + 1)
    extra = f"{also}, " if also else ""
    key = extra + ", ".join(f"c{k}" for k in numbers) + ", " + ", ".join(f"g{k}" for k in numbers)
    joins = " ".join(f"join {name} using (leaf{k})" for k, (name, _, _) in enumerate(trees, 1))
    body = costs(metric, scheme, parts, key, "src", "(select sum(n) from cells)", len(trees), scale, above)
    cut = extra + ", ".join(f"c{k}" for k in numbers)
    having = "having not bool_or(bad)" if scheme == "none" else ""
    return f"""{base}, {", ".join(ranged(name, k, n, width, scale) for k, (name, n, width) in enumerate(trees, 1))},
src as (select {key}, any_value({" + ".join(f"w{k}" for k in numbers)}) w, sa, cls, sum(n) n from cells {joins} group by {key}, sa, cls),{body},
totals as (select {cut}, cast(sum(gen + supp) as bigint) cost from cost group by {cut} {having})"""


EVT_TREES, EVT_SCALE = [("hours", 24, 6), ("days", 7, 4), ("ks", 100, 20)], 4554
EVT_ROWS = "select hour(ts) leaf1, dayofweek(ts) leaf2, cast(json_extract(props, '$.k') as int) leaf3, event_type sa, case when value > 250 then 1 else 0 end cls, strftime(time_bucket(interval 7 days, ts, timestamp '1970-01-01'), '%Y-%m-%d') \"day\" from (select distinct on (event_id) * from events)"


def optimum_evt(metric: str) -> str:
    base = f"with cells as (select leaf1, leaf2, leaf3, sa, cls, count(*) n from ({EVT_ROWS}) group by all)"
    return over_cuts(base, EVT_TREES, EVT_SCALE, metric, "none", 3) + " select min(cost) cost from totals having min(cost) is not null"


def releases_evt() -> str:
    base = f"with cells as (select \"day\", leaf1, leaf2, leaf3, sa, cls, count(*) n from ({EVT_ROWS}) group by all)"
    return over_cuts(base, EVT_TREES, EVT_SCALE, "loss", "none", 3, "", '"day"') + """
select "day", case when cost is null then 'BLOCKED' else 'RELEASED' end status, cast(n_rows as bigint) n_rows, cost
from (select "day", sum(n) n_rows from cells group by 1) left join (select "day", min(cost) cost from totals group by 1) using ("day")"""


def optimum_doc(metric: str) -> str:
    base = """with cells as (select case lang when 'de' then 0 when 'en' then 1 when 'es' then 2 else 3 end leaf1, cast(substr(source, 4) as int) leaf2,
  length(bin(greatest(n_chars, 1))) - 1 leaf3, toxic sa, quality cls, count(*) n from documents join labels using (doc_id) group by all)"""
    return over_cuts(base, [("langs", 4, 2), ("sources", 20, 5), ("lengths", 17, 4)], 912, metric, "drop_all", 1, "sa = 1 and 5 * n_i > nn") + " select min(cost) cost from totals having min(cost) is not null"


def attributes_line7() -> str:
    """DISCERN with thresholds of a quarter, for the supplier's nation alone and with the quantity."""
    nations = "(select n_nationkey, cast(dense_rank() over (order by r_name, n_name) - 1 as int) leaf1 from nation join region on n_regionkey = r_regionkey)"
    out = []
    for m, trees in ((1, [("nations", 25, 5)]), (2, [("nations", 25, 5), ("quantities", 50, 10)])):
        more = ", cast(l_quantity as int) - 1 leaf2" if m == 2 else ""
        base = f"with cells as (select leaf1{more}, p_brand sa, 0 cls, count(*) n from lineitem join part on l_partkey = p_partkey join supplier on s_suppkey = l_suppkey join {nations} on s_nationkey = n_nationkey group by all)"
        for scheme in ("none", "drop_all"):
            out.append(f"select cast({m} as bigint) m, '{scheme.upper()}' scheme, (select min(cost) from ({over_cuts(base, trees, 24 * 49, 'discern', scheme, 4)} select cost from totals)) cost")
    return "\nunion all\n".join(out)


LEVELS = """lv as (select l1, l2, nk, b, case l1 when 0 then -1 when 1 then 100 + rk else nk end g1,
    case l2 when 0 then 0 when 1 then (b + 1) // 4 when 2 then 100 + (b + 1) // 2 else 200 + b end g2,
    case l1 when 0 then 120 when 1 then 20 else 0 end + case l2 when 0 then 120 when 1 then case when b >= 7 then 24 else 36 end when 2 then case when b = 9 then 0 else 12 end else 0 end w, sa, cls
  from cust, (select unnest(range(0, 3)) l1), (select unnest(range(0, 4)) l2))"""


def lattice(parts: int) -> str:
    return f"""p{parts} as (select {parts} parts, l1, l2, sum(n * w) loss, sum(n * n) discern, sum(n - m) classify from (
    select l1, l2, g1, g2, any_value(w) w, sum(n_i) n, max(n_i) * {parts} > sum(n_i) bad, greatest(sum(n0), sum(n_i) - sum(n0)) m
    from (select l1, l2, g1, g2, any_value(w) w, sa, count(*) n_i, sum(case when cls = 0 then 1 else 0 end) n0 from lv group by l1, l2, g1, g2, sa) group by l1, l2, g1, g2)
  group by l1, l2 having not bool_or(bad))"""


FULL_DOMAIN = f"with {CUST}, {LEVELS}, {', '.join(lattice(p) for p in (2, 3, 4))}, a as (select * from p2 union all select * from p3 union all select * from p4)\n" + "\nunion all\n".join(
    f"select cast(parts as bigint) parts, '{m.upper()}' metric, cast(min({m}) as bigint) cost, count(*) n_allowed from a group by parts" for m in ("loss", "discern")
)


def gap_full_domain() -> str:
    rows = [f"select cast({p} as bigint) parts, '{m.upper()}' metric, (select min(cost) from ({all_cuts(m, 'none', p)} select cost from totals)) ours, (select cast(min({m}) as bigint) from a where parts = {p}) lattice" for p in (2, 3, 4) for m in ("loss", "discern", "classify")]
    return FULL_DOMAIN[: FULL_DOMAIN.index("\nselect")] + ", gaps as (" + "\nunion all\n".join(rows) + ") select parts, metric, ours, lattice, case when ours > 0 then (lattice - ours) * 1000 // ours end gap from gaps"


def cost_table() -> str:
    """The optimum of CUST by parts, metric and scheme."""
    return "\nunion all\n".join(f"select cast({p} as bigint) parts, '{m.upper()}' metric, '{x.upper()}' scheme, (select min(cost) from ({all_cuts(m, x, p)} select cost from totals)) cost" for p in (2, 3, 4) for m, xs in (("loss", tuple(LEFT)), ("discern", ("none", "drop_all", "drop_minimum"))) for x in xs)


SAFE = """q2 as (select nation, balance, any_value(n) n, cast(sum(case when any_bad then n_i - kept else 0 end) as bigint) d from v group by nation, balance),
f as (select nation, balance, b, count(*) s from c group by all), tops as (select nation, balance, unnest(range(0, most + 1)) t from (select nation, balance, cast(max(s) as bigint) most from f group by nation, balance)),
lev as (select nation, balance, t, cast(sum(least(s, t)) as bigint) kept_t, cast(sum(least(s, t) * least(s, t)) as bigint) sq, cast(sum(case when s > t then 1 else 0 end) as bigint) above from tops join f using (nation, balance) group by all),
ends as (select nation, balance, (n - x) * (select count(*) from cust) + sq + (x - kept_t) * (2 * t + 1) cost from (select *, unnest([kept_t, least(kept_t + above, n - d)]) x from lev join q2 using (nation, balance) where kept_t <= n - d))
select nation, balance, cast(min(cost) as bigint) bound from ends group by nation, balance"""


def ord_base(sa: str) -> str:
    items = ", i as (select l_orderkey, count(*) items from lineitem group by 1)"
    join = "left join i on l_orderkey = o_orderkey"
    return f"""with z as (select 1){items}, o as (
  select o_orderkey id, n_name nation0, r_name region, year(o_orderdate) y, quarter(o_orderdate) q, cast(floor(o_totalprice / 10000) as int) p, c_mktsegment segment, o_orderstatus status, {sa} sa,
    case when (floor(o_totalprice / 10000) >= 25) <> ((o_orderkey * 2654435761) % 100 < 15) then 1 else 0 end cls
  from orders join customer on o_custkey = c_custkey join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey {join}
  where floor(o_totalprice / 10000) between 0 and 49 and (year(o_orderdate) - 1995) * 4 + quarter(o_orderdate) - 1 between 0 and 26)"""


ITEMS = ord_base("cast(coalesce(items, 0) as int)")
PRIORITY = ord_base("o_orderpriority")
LINE = """select cast(cast(l_quantity as int) as varchar) quantity, cast(cast(round(l_discount * 100) as int) as varchar) discount, cast(cast(round(l_tax * 100) as int) as varchar) tax, cast(l_linenumber as varchar) linenumber"""


def bound(kind: str) -> str:
    """Blocks at the fixed cut; parts by single balances; a row loses 20 for its region at the finest cut."""
    base = FIXED + """
f as (select nation, balance, b, count(*) n_sub from c group by all),
g as (select nation, balance, cast(sum(n_sub * 20) as bigint) gen, cast(sum(n_sub * n_sub) as bigint) squares from f group by all),
q as (select nation, balance, any_value(n) n, bool_or(any_bad) any_bad, cast(sum(case when bad then (4 * n_i - n + 2) // 3 else 0 end) as bigint) d1, cast(sum(case when any_bad then n_i - kept else 0 end) as bigint) d2 from v group by nation, balance)
"""
    value = {"generic": "greatest(gen, d2 * 480)", "blank": "gen + d1 * 240", "none": "case when not any_bad then squares end", "drop_sorted": "(n - d2) * 20 + d2 * 480"}[kind]
    return base + f"select nation, balance, {value} bound from g join q using (nation, balance)"


def _oracles() -> dict[str, str]:
    out = {
        "cells_cust": f"with {CUST} select nation0 nation, cast(b as varchar) balance, sa, cls, count(*) cnt from cust group by all",
        "cells_ord": ITEMS + " select nation0 nation, y || 'Q' || q as \"quarter\", cast(p as varchar) price, segment, status, sa, cls, count(*) cnt from o group by all",
        "cells_line5": LINE + ", l_returnflag returnflag, p_brand sa, case when l_linestatus = 'O' then 1 else 0 end cls, count(*) cnt from lineitem join part on l_partkey = p_partkey group by all",
        "cells_line7": LINE + ", n_name nation, year(l_shipdate) || 'Q' || quarter(l_shipdate) as \"quarter\", p_type \"type\", p_brand sa, case when l_linestatus = 'O' then 1 else 0 end cls, count(*) cnt from lineitem join part on l_partkey = p_partkey join supplier on s_suppkey = l_suppkey join nation on s_nationkey = n_nationkey where year(l_shipdate) between 1995 and 2001 group by all",
        "cells_evt": "select cast(hour(ts) as varchar) as \"hour\", cast(dayofweek(ts) + 1 as varchar) as \"weekday\", cast(cast(json_extract(props, '$.k') as int) as varchar) k, event_type sa, case when value > 250 then 1 else 0 end cls, count(*) cnt from events group by all",
        "cells_doc": "select lang, source, cast(length(bin(greatest(n_chars, 1))) - 1 as varchar) length, toxic sa, quality cls, count(*) cnt from documents join labels using (doc_id) group by all",
        "cells_conv": "with r as (select conv_id, role, count(*) n from conversations group by all), d as (select conv_id, role from r qualify row_number() over (partition by conv_id order by n desc, role) = 1), c as (select conv_id, count(*) turns, avg(length(text)) l from conversations group by 1) select cast(turns as varchar) turns, cast(least(cast(floor(l / 50) as int), 19) as varchar) length, role sa, 0 cls, count(*) cnt from c join d using (conv_id) where turns between 2 and 8 group by all",
        "occurrences_cust": f"""with {CUST}, n as (select 'nation' attr, nation0 label, 1 x from cust union all select 'nation', region, 1 from cust union all select 'nation', 'any', 1 from cust
union all select 'balance', 'any', 1 from cust union all select 'balance', cast(b as varchar), 1 from cust union all select 'balance', {TWO}, 1 from cust where b < 9
union all select 'balance', case when b <= 2 then '[-1,2]' when b <= 6 then '[3,6]' else '[7,9]' end, 1 from cust) select attr, label, count(*) n from n group by all""",
        "cut_counts": "select * from (values ('cust', '2508'), ('ord', '561924'), ('line5', '8250'), ('line7', '87800625'), ('evt', '2805'), ('doc', '1445'), ('conv', '85'), ('toy', '25')) t(workload, n_cuts)",
        "cut_list_cust": f"with {CUTS}, a as (select c1, count(distinct g1) n from nc group by 1), b as (select c2, count(distinct g2) n from bc group by 1) select a.n + b.n n_nodes, count(*) n_cuts from a, b group by 1",
        "generalize_cust": f"with {CUST} select id, region nation, {TWO} balance, sa, cls from cust",
        "roll_up_finest_cust": f"with {CUST} select region nation, {TWO} balance, sa, cls, count(*) cnt from cust group by all",
        "grouping_sets_ord": ITEMS + " select 'nation' attr, nation0 \"label\", count(*) n from o group by 2 union all select 'quarter', y || 'Q' || q, count(*) from o group by 2 union all select 'price', cast(p as varchar), count(*) from o group by 2 union all select 'segment', segment, count(*) from o group by 2 union all select 'status', status, count(*) from o group by 2",
        "range_lookup_balance": f"""with {CUST}, n as (select 'any' label, 0 depth, b from cust union all select case when b <= 2 then '[-1,2]' when b <= 6 then '[3,6]' else '[7,9]' end, 1, b from cust
union all select {TWO}, 2, b from cust union all select cast(b as varchar), 3, b from cust where b < 9) select label, cast(depth as bigint) depth, count(*) n from n group by all""",
        "block_sizes_cust": fixed("select nation, balance, n from t"),
        "confidence_cust": fixed("select nation, balance, sa, n_i, n from v"),
        "violations_uniform_cust": fixed("select nation, balance, sa, n_i, n from v where bad"),
        "thresholds_by_frequency_ord": ITEMS + ", f as (select sa, count(*) n from o group by 1), a as (select sa, n * (select count(*) from f) p, 4 * (select sum(n) from f) q from f), b as (select sa, case when 4 * p <= q then 1 when p >= q then 1 else p end p, case when 4 * p <= q then 4 when p >= q then 1 else q end q from a) select cast(sa as bigint) sa, cast(p // gcd(cast(p as bigint), cast(q as bigint)) as bigint) num, cast(q // gcd(cast(p as bigint), cast(q as bigint)) as bigint) den from b",
        "violations_by_frequency_ord": ITEMS + ", f as (select sa, count(*) n from o group by 1), a as (select sa, n * (select count(*) from f) p, 12 * (select sum(n) from f) q from f), th as (select sa, case when 12 * p <= q then 1 when p >= q then 1 else p end p, case when 12 * p <= q then 12 when p >= q then 1 else q end q from a), h as (select region nation, cast(y as varchar) as \"quarter\", sa, count(*) n_i from o group by all), g as (select *, cast(sum(n_i) over (partition by nation, \"quarter\") as bigint) n from h) select nation, \"quarter\", cast(sa as bigint) sa, n_i, n from g join th using (sa) where n_i * q > p * n",
        "min_removals_cust": fixed("select nation, balance, sa, n_i, n, cast(case when bad then (4 * n_i - n + 2) // 3 else 0 end as bigint) removed from v"),
        "min_removals_recursive_cust": fixed("select nation, balance, sa, n_i, n, cast(n_i - kept as bigint) removed from v"),
        "kept_closed_form_cust": fixed("select nation, balance, n, cast(k as bigint) kept from t join k using (nation, balance)"),
        "release_check_cust": fixed("select s scheme, case when s = 'NONE' then (select count(*) from v where bad) else 0 end n_violations from (values ('NONE'), ('BLANK_VIOLATORS'), ('BLANK_ALL'), ('DROP_MINIMUM'), ('DROP_ALL')) z(s)"),
        "residual_risk_cust": fixed("select nation, balance, any_value(n) n, cast(sum(case when not bad then 1 else 0 end) as bigint) n_seen, cast(sum(case when bad then n_i else 0 end) as bigint) n_blanked, (select count(distinct sa) from c) n_domain, sum(case when not bad then 1 else 0 end) = (select count(distinct sa) from c) - 1 guessable from v group by nation, balance having sum(case when bad then n_i else 0 end) > 0"),
        "exclusive_labels_cust": "select * from (values ('nation', cast(0 as bigint)), ('balance', cast(0 as bigint))) t(attr, n_overlaps)",
        "deleted_rows_except_cust": RANKED + " select id from r where place > kept_n",
        "common_blocks_cust": RANKED + " select distinct nation, balance from r where place <= kept_n intersect select distinct nation, balance from r where not any_bad",
        "quota_window_ord": PRIORITY + ", b as (select id, cast(((y - 1995) * 4 + q - 1) // 4 as bigint) \"year\", sa, cast(cls as bigint) cls from o) select id, \"year\", sa, cls from b qualify row_number() over (partition by \"year\", sa order by cls desc, id desc) <= 3",
        "full_domain_cust": FULL_DOMAIN,
        "search_accounting_cust": "select * from (values " + ", ".join(f"('{m}', '{s}', cast(2508 as bigint))" for m, ss in (("LOSS", ("NONE", "BLANK_VIOLATORS", "BLANK_ALL", "DROP_MINIMUM", "DROP_ALL")), ("DISCERN", ("NONE", "DROP_ALL", "DROP_MINIMUM")), ("CLASSIFY", ("NONE", "DROP_ALL", "DROP_MINIMUM"))) for s in ss) + ") t(metric, scheme, n_cuts)",
        "amplify_counts_line5": "select cast(variant as bigint) variant, p_brand sa, count(*) n from lineitem join part on l_partkey = p_partkey, (select unnest(range(0, 3)) variant) group by all",
        "fpgrowth_cust": RANKED + ", p as (select * from r where place <= kept_n), i as (select 'balance=' || balance || '|nation=' || nation pair from p union all select 'balance=' || balance || '|sa=' || sa from p union all select 'nation=' || nation || '|sa=' || sa from p) select pair, count(*) n from i group by 1 having count(*) >= ceil(0.03 * (select count(*) from p))",
        "stream_cells_evt": "select strftime(time_bucket(interval 7 days, ts, timestamp '1970-01-01'), '%Y-%m-%d') \"day\", event_type sa, count(*) cnt from (select distinct on (event_id) * from events) group by all",
        "backends_cust": all_cuts("discern", "none", 3) + "\nselect x backend, (select min(cost) from totals) cost from (values ('local'), ('parallel'), ('wave')) t(x)",
    }
    schemes = {"loss": tuple(LEFT), "discern": ("none", "drop_all", "drop_minimum"), "classify": ("none", "drop_all", "drop_minimum")}
    for scheme in LEFT:
        out[f"suppress_{scheme}_cust"] = suppress(scheme)
        out[f"published_{scheme}_cust"] = published(scheme)
    for metric, legal in schemes.items():
        for scheme in legal:
            out[f"cost_{metric}_{scheme}_cust"] = cost_cust(metric, scheme)
            out[f"brute_{metric}_{scheme}_cust"] = top(metric, scheme, 10, False)
            for parts in (2, 3, 4):
                out[f"optimum_{metric}_{scheme}_cust_l{parts}"] = optimum(metric, scheme, parts)
    for scheme in schemes["classify"]:
        body = costs("classify", scheme, 4, "nation, yr, price", "src", "0", 5, 1)
        total = "case when not bool_or(bad) then cast(sum(gen + supp) as bigint) end" if scheme == "none" else "cast(sum(gen + supp) as bigint)"
        out[f"cost_classify_{scheme}_ord"] = PRIORITY + f", src as (select region nation, y yr, p // 10 price, 0 w, sa, cls, count(*) n from o group by all),{body} select {total} total, cast(sum(gen) as bigint) gen, cast(sum(supp) as bigint) supp, count(*) n_blocks, cast(sum(gone) as bigint) n_suppressed from cost"
    for kind in ("generic", "blank", "drop_sorted", "none"):
        out[f"bound_{kind}_cust"] = bound(kind)
    out["bound_safe_discern_cust"] = FIXED + SAFE
    for metric in ("loss", "discern"):
        out[f"optimum_evt_{metric}"] = optimum_evt(metric)
        out[f"optimum_doc_{metric}_custom"] = optimum_doc(metric)
    out |= {"gap_full_domain_cust": gap_full_domain(), "cost_table_cust": cost_table(), "attributes_costs_line7": attributes_line7(), "stream_release_evt": releases_evt()}
    for scheme in ("none", "drop_minimum"):
        out[f"top_h_{scheme}_cust"] = top("loss", scheme, 5, True)
    return out


ORACLES = _oracles()
