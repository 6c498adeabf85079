"""SQL for the registered queries, written out by enumeration. Uses nothing of the engine."""

from __future__ import annotations

from itertools import combinations
from math import comb


def bin_(x: str, bins: int, low: float, high: float) -> str:
    return f"cast(greatest(1, least({bins}, floor(({x}::double - ({float(low)!r})::double) / ({float(high - low)!r})::double * {float(bins)!r}::double) + 1)) as int)"


LI4 = f"""select l_returnflag as flag, l_linestatus as status, l_linenumber as line, {bin_('l_tax', 9, 0, 0.08)} as tax, l_quantity, l_extendedprice, l_discount from lineitem"""

LI10 = f"""select {bin_('l_quantity', 20, 1, 50)} as qty, {bin_('l_extendedprice', 20, 900, 105000)} as price, {bin_('l_discount', 20, 0, 0.1)} as disc, {bin_('l_tax', 20, 0, 0.08)} as tax,
 l_linenumber as line, case l_returnflag when 'A' then 1 when 'N' then 2 else 3 end as flag, cast(l_partkey % 20 + 1 as int) as part, cast(l_suppkey % 20 + 1 as int) as supp,
 cast(month(l_shipdate) as int) as month, cast(greatest(1, least(7, year(l_shipdate) - 1991)) as int) as year from lineitem"""
TEN = ["qty", "price", "disc", "tax", "line", "flag", "part", "supp", "month", "year"]
CARDS = {"qty": 20, "price": 20, "disc": 20, "tax": 20, "line": 7, "flag": 3, "part": 20, "supp": 20, "month": 12, "year": 7}
FOUR = ["flag", "status", "line", "tax"]
FOUR_TYPES = {"flag": "varchar", "status": "varchar", "line": "int", "tax": "int"}

WIDE19 = f"""select l_linenumber as line, {bin_('l_quantity', 20, 1, 50)} as qty, {bin_('l_extendedprice', 20, 900, 105000)} as price, {bin_('l_discount', 20, 0, 0.1)} as disc, {bin_('l_tax', 20, 0, 0.08)} as tax,
 list_position(['A','N','R'], l_returnflag)::int as flag, list_position(['F','O'], l_linestatus)::int as status, cast(greatest(1, least(7, year(l_shipdate) - 1991)) as int) as year, cast(month(l_shipdate) as int) as month,
 cast((length(p_brand) * 7 + ascii(right(p_brand, 1)) + 10 * ascii(left(right(p_brand, 2), 1))) % 20 + 1 as int) as brand, cast(length(p_type) % 20 + 1 as int) as ptype, {bin_('p_size', 20, 1, 50)} as psize, {bin_('p_retailprice', 20, 900, 2000)} as retail,
 list_position(['F','O','P'], o_orderstatus)::int as ostatus, {bin_('o_totalprice', 20, 1000, 500000)} as total, cast(least(5, ascii(o_orderpriority) - 48) as int) as prio, cast(length(c_mktsegment) % 5 + 1 as int) as seg,
 cast(c_nationkey % 20 + 1 as int) as cnation, cast(s_nationkey % 20 + 1 as int) as snation
 from lineitem join orders on l_orderkey = o_orderkey join customer on o_custkey = c_custkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey"""
NINETEEN = ["line", "qty", "price", "disc", "tax", "flag", "status", "year", "month", "brand", "ptype", "psize", "retail", "ostatus", "total", "prio", "seg", "cnation", "snation"]


def embed(bins: int, dims: int) -> str:
    return "select " + ", ".join(f"{bin_(f'embedding[{i + 1}]', bins, -0.6, 0.6)} as e{i + 1}" for i in range(dims)) + ", label from embeddings"


def with_base(base: str, body: str) -> str:
    return f"with t as materialized ({base}) {body}"


def wide(base: str, cols: list[str], sets: list[tuple[int, ...]], types: dict[str, str] | None = None, aggs: str = "count(*) as cnt", flags: bool = False, having: str = "", fixed: tuple[str, ...] = ()) -> str:
    parts = []
    for s in sets:
        shown = [c if i in s else f"null::{(types or {}).get(c, 'int')} as {c}" for i, c in enumerate(cols)]
        marks = [f"{0 if i in s else 1}::tinyint as grp_{c}" for i, c in enumerate(cols)] if flags else []
        keys = [*fixed, *(cols[i] for i in s)]
        parts.append(f"select {', '.join([*fixed, *shown, *marks, aggs])} from t {'group by ' + ', '.join(keys) if keys else ''} {having}")
    return with_base(base, " union all ".join(parts))


def compact(base: str, cols: list[str], sets: list[tuple[int, ...]], *, cast: str = "", names: list[str] | None = None, aggs: str = "count(*) as cnt", having: str = "", fixed: tuple[str, ...] = ()) -> str:
    parts = []
    for s in sets:
        shown = [f"{cols[p]}{'::' + cast if cast else ''} as {(names or [f'c{j + 1}' for j in range(len(s))])[j]}" for j, p in enumerate(s)]
        where = [f"{p + 1} as pos{j + 1}" for j, p in enumerate(s)]
        keys = [*fixed, *(cols[p] for p in s)]
        parts.append(f"select {', '.join([*fixed, *shown, *where, aggs])} from t group by {', '.join(keys)} {having}")
    return with_base(base, " union all ".join(parts))


def pairs(n: int) -> list[tuple[int, ...]]:
    return list(combinations(range(n), 2))


NULLS = f"select nullif(flag, 'N') as flag, status, nullif(line, 3) as line, tax from ({LI4})"
FOUR_WIDE = wide(LI4, FOUR, pairs(4), FOUR_TYPES)
FOUR_COMPACT = compact(LI4, FOUR, pairs(4), cast="varchar")
TEN_PAIRS = compact(LI10, TEN, pairs(10))
TEN_TRIPLES = compact(LI10, TEN, list(combinations(range(10), 3)))
EV5 = "select ts, event_type, cast(hour(ts) as int) as hr, cast(dayofweek(ts) + 1 as int) as wd, cast(floor(cast(json_extract_string(props, '$.k') as int) / 10) as int) as kk from events"
E12 = [f"e{i + 1}" for i in range(12)]
TALKS = "select role, turn, cast(least(5, floor(length(text) / 100)) as int) as size from conversations"
TERMS = ("the", "of", "de", "der", "la", "und", "que", "et")
DOCS = "select lang, cast(least(8, floor(log2(greatest(n_chars, 1)) / 2) + 1) as int) as size, " + ", ".join(f"list_contains(regexp_split_to_array(lower(text), '[^\\p{{L}}]+'), '{t}')::int as t_{t}" for t in TERMS) + ", quality, toxic from documents join labels using (doc_id)"


def joined_keys(base: str, cols: list[str], ks: range, least: int) -> str:
    parts = []
    for k in ks:
        for s in combinations(range(len(cols)), k):
            key = " || ',' || ".join(f"{cols[p]}::varchar" for p in s)
            parts.append(f"select {k} as k, '{','.join(str(p + 1) for p in s)}' as positions, {key} as key, count(*) as cnt from t group by {', '.join(cols[p] for p in s)} having count(*) >= {least}")
    return with_base(base, " union all ".join(parts))


def dependence() -> str:
    parts = []
    for a, b in pairs(10):
        x, y = TEN[a], TEN[b]
        parts.append(f"""select {a + 1} as pos1, {b + 1} as pos2, mi, chi2, case when d > 1 then sqrt(greatest(0, chi2) / n / (d - 1)) else 0 end as v from (
 select sum(c / n * log2(c * n / (cx * cy))) as mi, sum(c * c * n / (cx * cy)) - max(n) as chi2, max(n) as n, least(max(dx), max(dy)) as d from (
 select c::double as c, sum(c) over (partition by {x})::double as cx, sum(c) over (partition by {y})::double as cy, sum(c) over ()::double as n, (select count(distinct {x}) from t) as dx, (select count(distinct {y}) from t) as dy
 from (select {x}, {y}, count(*) as c from t group by all)))""")
    return with_base(LI10, f"select pos1, pos2, round(mi, 6) as mi, round(chi2, 4) as chi2, round(v, 6) as v from ({' union all '.join(parts)})")


def entropies() -> str:
    parts = [f"select {a + 1} as pos1, {b + 1} as pos2, count(*) as groups, round(sum(-c / n * log2(c / n)), 5) as entropy from (select c::double as c, sum(c) over ()::double as n from (select count(*) as c from t group by {TEN[a]}, {TEN[b]}))" for a, b in pairs(10)]
    return with_base(LI10, " union all ".join(parts))


def gains() -> str:
    parts = []
    for i, c in enumerate(E12):
        parts.append(f"""select {i + 1} as pos1, round(before - after, 6) as gain, round(g, 6) as gini from
 (select sum(m * h) / sum(m) as after, sum(m * g) / sum(m) as g from (select max(m) as m, sum(-c / m * log2(c / m)) as h, 1 - sum(c / m * c / m) as g from
 (select {c}, count(*)::double as c, sum(count(*)) over (partition by {c})::double as m from t group by {c}, label) group by {c})),
 (select sum(-c / n * log2(c / n)) as before from (select count(*)::double as c, sum(count(*)) over ()::double as n from t group by label))""")
    return with_base(embed(10, 12), " union all ".join(parts))


def top3() -> str:
    parts = [f"select {TEN[a]} as c1, {TEN[b]} as c2, {a + 1} as pos1, {b + 1} as pos2, count(*) as cnt, cast(row_number() over (order by count(*) desc, {TEN[a]}, {TEN[b]}) as int) as rank from t group by {TEN[a]}, {TEN[b]} qualify rank <= 3" for a, b in pairs(10)]
    return with_base(LI10, " union all ".join(parts))


def ranks() -> str:
    parts = []
    for a, b in pairs(4):
        w = "over (order by count(*) desc)"
        parts.append(f"select {FOUR[a]}::varchar as c1, {FOUR[b]}::varchar as c2, {a + 1} as pos1, {b + 1} as pos2, count(*) as cnt, cast(rank() {w} as int) as rnk, cast(dense_rank() {w} as int) as dense, round(percent_rank() {w}, 6) as share from t group by {FOUR[a]}, {FOUR[b]}")
    return with_base(LI4, " union all ".join(parts))


def cumulative() -> str:
    parts = [f"select {i + 1} as pos1, {c} as c1, cnt, sum(cnt) over (order by {c})::bigint as running, round(avg(cnt) over (order by {c} rows between 1 preceding and 1 following), 6) as smoothed from (select {c}, count(*) as cnt from t group by {c})" for i, c in enumerate(TEN)]
    return with_base(LI10, " union all ".join(parts))


def occupancy() -> str:
    parts = [f"select {i}::bigint as combo_id, count(*) as groups, {CARDS[TEN[a]] * CARDS[TEN[b]]}::bigint as cells, round(count(*) / {CARDS[TEN[a]] * CARDS[TEN[b]]}, 6) as occupancy from (select distinct {TEN[a]}, {TEN[b]} from t)" for i, (a, b) in enumerate(pairs(10))]
    return with_base(LI10, " union all ".join(parts))


def stacked() -> str:
    parts = [f"select {i}::bigint as combo_id, {', '.join(x if c == x else f'null::int as {x}' for x in TEN)}, count(*) as cnt from t group by {c}" for i, c in enumerate(TEN)]
    return with_base(LI10, " union all ".join(parts))


def rules() -> str:
    cols, parts = ["role", "turn", "size"], []
    for a, b in pairs(3):
        for keep, out in ((a, b), (b, a)):
            parts.append(f"""select '{a + 1},{b + 1}' as positions, {cols[a]}::varchar || ',' || {cols[b]}::varchar as key, {out + 1} as consequent, c as support, round(c / n, 6) as confidence from
 (select {cols[a]}, {cols[b]}, count(*) as c from t group by all having count(*) >= 10) join (select {cols[keep]}, count(*) as n from t group by all having count(*) >= 10) using ({cols[keep]}) where c / n >= 0.2""")
    return with_base(TALKS, " union all ".join(parts))


def windowed() -> str:
    cols = ["event_type", "hr", "wd"]
    parts = [f"select strftime(date_trunc('day', ts), '%Y-%m-%d') as day, {i}::bigint as combo_id, {cols[a]}::varchar || ',' || {cols[b]}::varchar as key, count(*) as cnt from t group by all" for i, (a, b) in enumerate(pairs(3))]
    return with_base(EV5, " union all ".join(parts))


def levels() -> str:
    parts = []
    for k in range(5):
        for s in combinations(range(4), k):
            shown = [c if i in s else f"null::{FOUR_TYPES[c]} as {c}" for i, c in enumerate(FOUR)]
            marks = [f"{0 if i in s else 1}::tinyint as grp_{c}" for i, c in enumerate(FOUR)]
            group = "group by " + ", ".join(FOUR[i] for i in s) if s else ""
            parts.append(f"select {', '.join([*shown, *marks])}, count(*) as cnt, {k} as k from t {group}")
    return with_base(LI4, " union all ".join(parts))


def listed(sets: list[tuple[int, ...]], extra: dict[str, int] | None = None, having: str = "") -> str:
    """One grouping for each set of the four attributes, as often as it stands there. ``extra``: flags by name and attribute."""
    parts = []
    for s in sets:
        shown = [c if i in s else f"null::{FOUR_TYPES[c]} as {c}" for i, c in enumerate(FOUR)]
        marks = [f"{0 if i in s else 1}::tinyint as {name}" for name, i in (extra or {}).items()]
        body = f"select {', '.join([*shown, *marks])}, count(*) as cnt from t" + (f" group by {', '.join(FOUR[i] for i in s)}" if s else "")
        parts.append(f"{body} {having.replace('$line', str(0 if 2 in s else 1))}")
    return with_base(LI4, " union all ".join(parts))


def values(names: str, rows: list[tuple]) -> str:
    text = ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else f"{v!r}" for v in r) + ")" for r in rows)
    return f"select * from (values {text}) as v({names})"


def lattice() -> str:
    rows = [(n, k, str(2**n), n + 1, str(comb(n, k))) for n in range(1, 31) for k in range(n + 1)]
    return values('n, k, "cube", "rollup", level', rows)


def lengths() -> str:
    rows = []
    for n in (4, 8, 12):
        names = [f"A{i + 1}" for i in range(n)]
        sets = ", ".join("(" + ", ".join(s) + ")" for s in combinations(names, 2))
        marks = []
        for bits in range(2**n):
            if bin(bits).count("1") != 2:
                marks.append("(" + " AND ".join(f"GROUPING({c}) = {bits >> i & 1}" for i, c in enumerate(names)) + ")")
        rows += [
            (n, "operator", len(f"GROUP BY GROUPING COMBINATIONS(({', '.join(names)}), 2)")),
            (n, "sets", len(f"GROUP BY GROUPING SETS ({sets})")),
            (n, "cube", len(f"GROUP BY CUBE({', '.join(names)}) HAVING NOT({' OR '.join(marks)})")),
        ]
    return f"select n, form, chars::bigint as chars from ({values('n, form, chars', rows)})"


def bayes() -> str:
    features = ["size", *[f"t_{t}" for t in TERMS]]
    # a value's share of a class, add-one smoothed over the values that the attribute has
    terms = " + ".join(f"ln(((select count(*) from t b where b.lang = c.lang and b.{f} = k.{f}) + 1) / (c.n + (select count(distinct {f}) from t)))" for f in features)
    return _most_likely(features, f"{terms} + ln(c.n)")


def bayes_pairs() -> str:
    features = ["size", "t_the", "t_der", "t_la"]
    count = lambda *fs: "(select count(*) from t b where b.lang = c.lang and " + " and ".join(f"b.{f} = k.{f}" for f in fs) + ")"
    values = lambda f: f"(select count(distinct {f}) from t)"
    ways = []
    for f in features:
        first = f"(({count(f)} + 1) / ((select count(*) from t) + (select count(distinct lang) from t) * {values(f)}))"
        ways.append(" * ".join([first, *[f"(({count(f, g)} + 1) / ({count(f)} + {values(g)}))" for g in features if g != f]]))
    return _most_likely(features, f"ln({' + '.join(ways)})")


def _most_likely(features: list[str], score: str) -> str:
    names = ", ".join(features)
    return with_base(DOCS, f"""select actual, predicted, count(*) as cnt from (select t.lang as actual, p.lang as predicted from t join
 (select {names}, lang, row_number() over (partition by {names} order by score desc, lang desc) as r from
 (select {names}, c.lang, round({score}, 9) as score from (select distinct {names} from t) k cross join (select lang, count(*) as n from t group by lang) c)) p
 on {" and ".join(f"t.{f} = p.{f}" for f in features)} and p.r = 1) group by all""")


def rescan_costs(slots: int) -> str:
    """Rows read, passes and peak of a rescan over the complete grid of flags, states and line numbers, from the
    interval of rows that each group needs a slot for."""
    order = ("status", "flag", "line")  # slowest first
    rows = sorted((s, f, n) for f in "ANR" for s in "FO" for n in range(1, 8))
    needs: dict[tuple, list[int]] = {}
    for at, row in enumerate(rows):
        value = dict(zip(order, row, strict=True))
        for turn, pair in enumerate((("flag", "status"), ("flag", "line"), ("status", "line"))):
            run = [c for i, c in enumerate(order) if all(x in pair for x in order[: i + 1])]  # slowest columns, all in the pair
            same = [i for i, r in enumerate(rows) if all(r[order.index(c)] == value[c] for c in run)]
            needs.setdefault((turn, *(value[c] for c in pair)), [at, turn, same[-1]])
    waiting, start, read, passes, peak = sorted(needs.values()), 0, 0, 0, 0
    while start is not None:
        read, passes, held, refused = read + len(rows) - start, passes + 1, [], []
        for first, turn, end in waiting:
            held = [e for e in held if e >= first]
            (held.append(end) if len(held) < slots else refused.append((first, turn, end)))
            peak = max(peak, len(held))
        waiting, start = refused, min((r[0] for r in refused), default=None)
    return f"select {read}::bigint as rows_read, {passes}::bigint as passes, {peak}::bigint as peak"


def parents() -> str:
    """Sizes of all sets of levels 3 to 1, and for each set of the lower two its smallest superset a level up, then the first."""
    name = lambda s: ",".join(str(p + 1) for p in s)
    sized = " union all ".join(f"select '{name(s)}' as positions, {k} as k, count(*) as groups from (select distinct {', '.join(FOUR[p] for p in s)} from t)" for k in (1, 2, 3) for s in combinations(range(4), k))
    inside = values("positions, parent", [(name(s), name(p)) for k in (1, 2) for s in combinations(range(4), k) for p in combinations(range(4), k + 1) if set(s) <= set(p)])
    return with_base(LI4, f"""select positions, '' as parent, (select count(*) from t) as rows_read from ({sized}) where k = 3 union all
 select i.positions, parent, groups as rows_read from ({inside}) i join ({sized}) s on i.parent = s.positions qualify row_number() over (partition by i.positions order by groups, parent) = 1""")


def sessions() -> str:
    """Runs of events of one value, a new one where the gap to the event before is 30 minutes or more."""
    parts = []
    for i, c in enumerate(("event_type", "wd")):
        marked = f"select {c}, ts, case when ts - lag(ts) over w < interval 30 minutes then 0 else 1 end as fresh from t window w as (partition by {c} order by ts)"
        parts.append(f"select strftime(min(ts), '%Y-%m-%d %H:%M:%S') as start, {i}::bigint as combo_id, {c}::varchar as key, count(*) as cnt from (select {c}, ts, sum(fresh) over (partition by {c} order by ts rows unbounded preceding) as run from ({marked})) group by {c}, run")
    return with_base(EV5, " union all ".join(parts))


def sliding() -> str:
    parts = [f"select strftime(time_bucket(interval 12 hours, ts) - to_hours(12 * b.i::int), '%Y-%m-%d %H:%M:%S') as start, {i}::bigint as combo_id, {c}::varchar as key, count(*) as cnt from t cross join range(2) b(i) group by all" for i, c in enumerate(("event_type", "wd"))]
    return with_base(EV5, " union all ".join(parts))


def sweep() -> str:
    parts = []
    for bins in (5, 10, 20, 40, 60, 80):
        for i, s in enumerate(combinations(range(5), 3)):
            counted = f"select count(*) as c from ({embed(bins, 5)}) group by {', '.join(f'e{p + 1}' for p in s)}"
            parts.append(f"select {bins} as bins, {i}::bigint as combo_id, count(*) as groups, max(c) as largest, sum(c)::bigint as rows from ({counted})")
    return f"select bins, container, combo_id, groups, largest, rows from ({' union all '.join(parts)}) cross join (values ('array'), ('hash')) v(container)"


AGGS = "count(*) as cnt, round(sum(l_quantity), 6) as qty, round(min(l_extendedprice), 6) as low, round(max(l_extendedprice), 6) as high, round(avg(l_discount), 6) as disc"
#: Storage after each row of the small complete grid (fixed values).
GRID_STORAGE = [3, 5, 7, 8, 10, 11, 12, 12, 14, 15, 16, 12, 13, 13, 13, 12, 12, 11, 10, 8, 8, 7, 6, 0]
SUBSETS = [(i, ",".join(str(p + 1) for p in c)) for i, c in enumerate(combinations(range(6), 3))]

ORACLES = {
    "lineitem_pairs_wide": FOUR_WIDE,
    "lineitem_pairs_wide_flags": wide(LI4, FOUR, pairs(4), FOUR_TYPES, flags=True),
    "lineitem_pairs_compact": FOUR_COMPACT,
    "lineitem_pairs_compact_inferred_k": compact(LI4, FOUR, pairs(4), cast="varchar", names=["v1", "v2"]),
    "k_equals_n": wide(LI4, FOUR, [(0, 1, 2, 3)], FOUR_TYPES),
    "k_one": wide(LI4, FOUR, [(i,) for i in range(4)], FOUR_TYPES),
    "k_zero": wide(LI4, FOUR, [()], FOUR_TYPES),
    "k_zero_empty": wide(LI4 + " where l_linenumber < 0", FOUR, [()], FOUR_TYPES),
    "null_values_wide": wide(NULLS, FOUR, pairs(4), FOUR_TYPES, flags=True),
    "null_values_compact": compact(NULLS, FOUR, pairs(4), cast="varchar"),
    "fixed_class_pairs": compact(embed(8, 6), [f"e{i + 1}" for i in range(6)], pairs(6), fixed=("label",)),
    "having_pairs": compact(LI10, TEN, pairs(10), having="having count(*) >= 400"),
    **dict.fromkeys(["sum_min_max_avg_pairs", "sorted_sums"], wide(LI4, FOUR, pairs(4), FOUR_TYPES, aggs=AGGS)),
    "holistic_pairs": wide(LI4, FOUR, pairs(4), FOUR_TYPES, aggs="count(*) as cnt, count(distinct l_quantity) as quantities, quantile_cont(l_quantity, 0.5) as middle"),
    "containing_flag": wide(LI4, FOUR, [p for p in pairs(4) if 0 in p], FOUR_TYPES),
    **dict.fromkeys(["baseline_naive", "baseline_sets", "baseline_cube_filtered", "rescan_reuse", "rescan_printed", "rescan_last_seen", "rescan_per_partition"], FOUR_WIDE),
    "baseline_client_side": FOUR_COMPACT,
    "rollup": with_base(LI4, "select flag, status, line, grouping(flag)::tinyint as grp_flag, grouping(status)::tinyint as grp_status, grouping(line)::tinyint as grp_line, count(*) as cnt from t group by rollup(flag, status, line)"),
    "nation_rollup": "select r_name, n_name, grouping(r_name)::tinyint as grp_r_name, grouping(n_name)::tinyint as grp_n_name, count(*) as cnt from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey group by rollup(r_name, n_name)",
    "cube_all_levels": levels(),
    **dict.fromkeys(["baseline_sets_ten", "mem_array", "mem_hash", "mem_tree", "multi_p7_array", "multi_p7_hash", "multi_staged", "multi_capacity", "sort_prefix", "sort_last_seen", "sort_trace", "sort_any_order", "exploded", "chunked", "sliced_hash", "mem_runs", "rescan_ten", "rescan_ten_last_seen"], TEN_PAIRS),
    **dict.fromkeys(["mem_array_triples", "auto_ten", "sliced_triples"], TEN_TRIPLES),
    "preaggregated": compact(EV5, ["event_type", "hr", "wd", "kk"], pairs(4), cast="varchar"),
    "stacked_k1_from_k2": stacked(),
    "iceberg_pairs": joined_keys(LI10, TEN[:6], range(1, 4), 500),
    "embed_pairs_12d": compact(embed(20, 12), E12, pairs(12)),
    "embed_pairs_64d": compact(embed(20, 64), [f"e{i + 1}" for i in range(64)], pairs(64)),
    "embed_triples_12d": compact(embed(20, 12), E12, list(combinations(range(12), 3))),
    "bins40_quads": compact(embed(40, 7), E12[:7], list(combinations(range(7), 4))),
    "part_of_level": compact(embed(20, 64), [f"e{i + 1}" for i in range(64)], list(combinations(range(64), 3))[1000:1040]),
    "wide19_pairs": compact(WIDE19, NINETEEN, pairs(19)),
    "part_pairs": wide(f"select p_brand, p_type, {bin_('p_size', 10, 1, 50)} as size, {bin_('p_retailprice', 10, 900, 2000)} as price from part", ["p_brand", "p_type", "size", "price"], pairs(4), {"p_brand": "varchar", "p_type": "varchar"}),
    "densified": with_base(LI10, "select d.i::int as disc, p.i::int as price, count(t.disc) as cnt from range(1, 21) d(i) cross join range(1, 21) p(i) left join t on t.disc = d.i and t.price = p.i group by d.i, p.i"),
    "sql_clause_k": with_base(f"select * from ({LI4}) where tax > 2", " union all ".join(f"select {', '.join(c if i in s else f'null::{FOUR_TYPES[c]} as {c}' for i, c in enumerate(FOUR[:3]))}, {0 if 0 in s else 1}::tinyint as g1, {0 if 2 in s else 1}::tinyint as g3, count(*) as cnt, sum(l_quantity) as qty from t group by {', '.join(FOUR[i] for i in s)} having count(*) > 5" for s in pairs(3))),
    "sql_clause_names": with_base(LI4, " union all ".join(f"select {FOUR[a]}::varchar as v1, {FOUR[b]}::varchar as v2, {a + 1} as p1, {b + 1} as p2, count(*) as cnt from t group by {FOUR[a]}, {FOUR[b]}" for a, b in pairs(4))),
    "sql_beside_plain_column": listed([(0, 1, 2), (0, 1, 3), (0, 2, 3)], {"g0": 0, "g1": 3}, "having sum(l_quantity) > 100"),
    "sql_beside_rollup": listed([(*a, b) for a in ((), (0,), (0, 1)) for b in (2, 3)], {"g": 2}, "having count(*) > 3 or $line = 1"),
    "sql_beside_sets_and_cube": listed([tuple(sorted({*a, b, *c})) for a in ((0, 2), (2,), ()) for b in (2, 1) for c in ((3,), ())]),
    "sql_order_limit": with_base(LI4, "select flag, status, line, cnt from (" + " union all ".join(f"select {', '.join(c if i in s else f'null::{FOUR_TYPES[c]} as {c}' for i, c in enumerate(FOUR[:3]))}, count(*) as cnt, sum(l_quantity) as qty from t group by {', '.join(FOUR[i] for i in s)} having count(*) > 5" for s in pairs(3)) + ") order by qty desc, flag asc nulls last, line asc nulls first limit 7"),
    "occupancy": occupancy(),
    "packing_example": values("scan, combos, load", [(1, "AB", 20), (2, "AC", 15), (3, "ADCD", 16), (4, "BCBD", 20)]),
    "packed_budget_plan": values("combinations, per_scan, scans", [(495, 30, 17)]),
    "table1_costs": "select method, storage, scans::double as scans, rows_read, starts from (" + values("method, storage, scans, rows_read, starts", [("one scan", 26, 1.0, 24, ""), ("partitioned", 12, 3.0, 72, ""), ("sorted", 16, 1.0, 24, ""), ("rescan, 5 slots", 5, 3.29, 79, "1,3,6,11"), ("rescan, 9 slots", 9, 1.83, 44, "1,5")]) + ")",
    "trace_432": values('"row", storage', [(i + 1, v) for i, v in enumerate(GRID_STORAGE)]),
    "rescan_grid_costs": rescan_costs(10),
    "lattice_sizes": lattice(),
    "query_lengths": lengths(),
    "layout_costs": with_base(LI10, f"select measure, value::bigint as value from (select unnest(['wide_columns', 'wide_nulls', 'compact_columns', 'compact_nulls']) as measure, unnest([10, n * 8, 4, 0]) as value from (select {' + '.join(f'(select count(*) from (select distinct {TEN[a]}, {TEN[b]} from t))' for a, b in pairs(10))} as n))"),
    "sort_sharing": values("sets_of, sets, sorts", [("one level", 10, 10), ("whole lattice", 31, 10)]),
    "subsets_table": f"select combo_id::bigint as combo_id, positions, combo_id::bigint as ranked, positions as again from ({values('combo_id, positions', SUBSETS)})",
    "mutual_information": dependence(),
    "ranked_histograms": entropies(),
    "split_gain": gains(),
    "naive_bayes_counts": compact(embed(10, 12), E12, [(i,) for i in range(12)], fixed=("label",)),
    "bayes_predictions": bayes(),
    "bayes_pair_predictions": bayes_pairs(),
    "itemset_support": joined_keys(TALKS, ["role", "turn", "size"], range(1, 4), 10),
    "association_rules": rules(),
    "events_windowed_pairs": windowed(),
    "docs_label_pairs": compact(DOCS, ["lang", "size", "t_the", "t_der", "quality", "toxic"], pairs(6), cast="varchar"),
    "top_cells": top3(),
    "rank_numbers": "select 1 as least, 45 as most, 45::bigint as different",
    "group_quartiles": with_base(LI4, " union all ".join(f"select {i}::bigint as combo_id, part::int as part, count(*) as groups, sum(cnt)::bigint as cnt from (select count(*) as cnt, ntile(4) over (order by count(*) desc, {FOUR[a]}::varchar, {FOUR[b]}::varchar) as part from t group by {FOUR[a]}, {FOUR[b]}) group by part" for i, (a, b) in enumerate(pairs(4)))),
    "moving_sums": "select event_id, round(sum(value) over (partition by user_id order by floor(epoch(ts)) range between 3600 preceding and current row), 4) as hour from events",
    "common_groups": with_base(LI4, " union all ".join(f"select * from (select {c} as c1, {i + 1} as pos1 from t where flag = 'A' intersect select {c}, {i + 1} from t where flag = 'R')" for i, c in enumerate(["line", "tax"]))),
    "json_pairs": compact("select event_type, cast(json_extract_string(props, '$.k') as int) % 5 as k5, cast(json_extract_string(props, '$.k') as int) % 3 as k3 from events", ["event_type", "k5", "k3"], pairs(3), cast="varchar"),
    "joined_dimension_pairs": compact("select n_name, c_mktsegment, n_regionkey from customer join nation on c_nationkey = n_nationkey", ["n_name", "c_mktsegment", "n_regionkey"], pairs(3), cast="varchar"),
    "most_dependent_pairs": f"select pos1, pos2, round(mi, 4) as mi from ({dependence()}) order by round(mi, 4) desc, pos1 limit 3",
    "group_ranks": ranks(),
    "cumulative_histograms": cumulative(),
    "matrix_round_trip": with_base(LI10, "select line, flag::varchar as flag, count(*) as cnt from t group by line, flag"),
    "bag_equality": "select 0::bigint as differences",
    "range_join_bins": "select cast(floor((l_extendedprice - 900) / 10000) + 1 as int) as bin, count(*) as cnt from lineitem where l_extendedprice >= 900 and l_extendedprice < 120900 group by 1",
    "edge_bins": "select cast(greatest(1, least(12, floor((l_extendedprice - 900) / 10000) + 1)) as int) as bin, count(*) as cnt from lineitem group by 1",
    "as_of_join": "with k as (select list_sort(list(distinct event_type)) as names from events), l as (select event_id, user_id, ts from events, k where event_type = names[1]), r as (select user_id, ts, max(value) as value from events, k where event_type = names[2] group by 1, 2) select event_id, round(value, 6) as latest from l asof left join r on l.user_id = r.user_id and l.ts >= r.ts",
    "interval_join": "select l.user_id, count(*) as pairs from events l join events r on l.user_id = r.user_id and l.event_id <> r.event_id and epoch(l.ts)::bigint - epoch(r.ts)::bigint between 0 and 3600 group by 1",
    "anti_join": "select c_mktsegment, count(*) as cnt from customer where c_custkey not in (select o_custkey from orders where o_orderpriority like '1%') group by 1",
    "smallest_parents": parents(),
    "stored_level": compact(LI10, TEN, [pairs(10)[i] for i in (3, 17, 40)]),
    "load_formats": "select fmt, n_nationkey::bigint as n_nationkey, n_name, n_regionkey::bigint as n_regionkey from nation cross join (values ('csv'), ('json'), ('orc'), ('parquet')) v(fmt)",
    "prefix_changes": "with t as (select l_orderkey, l_linenumber, min(l_returnflag) as f, min(l_linestatus) as s from lineitem group by 1, 2) select l_orderkey, l_linenumber from t qualify lead(f || s) over (partition by l_orderkey order by l_linenumber) is distinct from f || s",
    "position_maps": wide(f"select flag, status, line::varchar as line, tax::varchar as tax from ({LI4})", FOUR, pairs(4), dict.fromkeys(FOUR, "varchar")),
    "client_copy": FOUR_COMPACT,
    "flag_histograms": "select l_returnflag, concat_ws(',', 0, " + ", ".join(f"count(*) filter (l_linenumber = {i})" for i in range(1, 8)) + ") as counts from lineitem group by 1",
    "running_level": with_base(EV5, " union all ".join(f"select {i}::bigint as combo_id, {a}::varchar || ',' || {b}::varchar as key, count(*) as cnt from t group by {a}, {b}" for i, (a, b) in enumerate(combinations(("event_type", "hr", "wd"), 2)))),
    "events_sliding": sliding(),
    "events_sessions": sessions(),
    "choose_p_stats": "with t as (select count(*) as n from lineitem), c as (" + values("combo_id, cells", [(i, (CARDS[TEN[a]] + 1) * (CARDS[TEN[b]] + 1)) for i, (a, b) in enumerate(pairs(10))]) + ") select combo_id::bigint as combo_id, least(cells, n)::bigint as size, greatest(1, least(45, 65536 // (16 * max(least(cells, n)) over ())))::int as p from c, t",
    "spark_counters": "select count(*) as rows_scanned, 0::bigint as bytes_spilled from lineitem",
    "bins_sweep": sweep(),
    "mixture_totals": "select source, i::bigint as combo_id, 20000::bigint as rows from range(15) r(i) cross join (values ('expressions'), ('data source')) v(source)",
}
