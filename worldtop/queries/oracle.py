"""DuckDB SQL that recomputes answers from the given tables, without any of the engine's shortcuts."""

from __future__ import annotations

PRIME = 2147483647
B = f"(((({{0}}) * 48271 + 11) % {PRIME}) * ((({{0}}) * 48271 + 11) % {PRIME}) % {PRIME})"


def b(number: str) -> str:
    return B.format(number)


def prob(number: str) -> str:
    return f"(({b(number)} % 999 + 1) / 1000.0::double)"


def place(number: str) -> str:
    return f"(((({b(number)} + 12345) * 69621) % {PRIME}) * 3 + 1) % {PRIME}"


EVENT_PROB = "case event_type when 'purchase' then 0.8::double when 'signup' then 0.7::double when 'click' then 0.6::double when 'view' then 0.5::double when 'error' then 0.4::double end"
PRIORITY_PROB = "case substr(o_orderpriority, 1, 1) when '1' then 0.8::double when '2' then 0.7::double when '3' then 0.6::double when '4' then 0.5::double when '5' then 0.4::double end"
LINEITEM = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"

#: Rows (key, seq, ts, score, prob) of each view.
VIEWS = {
    "events": f"select 'all' as key, event_id + 1 as seq, ts, value as score, {EVENT_PROB} as prob from events",
    "events_uniform": f"select 'all' as key, event_id + 1 as seq, ts, value as score, {prob('event_id')} as prob from events",
    "events_gapped": f"select 'all' as key, event_id + 1 as seq, ts, value as score, {EVENT_PROB} as prob from events where (event_id // 60) % 4 = 0",
    "events_by_type": f"select event_type as key, row_number() over (partition by event_type order by event_id) as seq, ts, value as score, {prob('event_id')} as prob from events",
    "orders": f"select o_orderstatus as key, row_number() over (partition by o_orderstatus order by o_orderdate, o_orderkey) as seq, o_orderdate as ts, o_totalprice as score, {PRIORITY_PROB} as prob from orders",
    "orders_by_priority": f"select o_orderpriority as key, row_number() over (partition by o_orderpriority order by o_orderdate, o_orderkey) as seq, o_orderdate as ts, o_totalprice as score, {prob('o_orderkey')} as prob from orders",
    "lineitem": f"""select 'all' as key, seq, null::timestamp as ts, (count(*) over () + 1 - row_number() over (order by {place('seq')}, seq))::double as score, {prob('seq')} as prob
        from (select row_number() over (order by {LINEITEM}) as seq from lineitem)""",
    "events_json": "select * from (select 'all' as key, event_id + 1 as seq, ts, value as score, ((props::json->>'k')::bigint + 1) / 101.0::double as prob from events) where prob > 0 and prob <= 1",
    "documents": """select 'all' as key, doc_id as seq, null::timestamp as ts, n_chars::double as score,
        case when quality = 1 then case when toxic = 1 then 0.5::double else 0.8::double end when quality = 0 then case when toxic = 1 then 0.3::double else 0.4::double end else 0.6::double end as prob
        from documents left join labels using (doc_id)""",
}


def rowed(view: str, w: int, step: int) -> str:
    """Rows of the full windows of w rows that end at multiples of step: g names a window."""
    return f"""select v.key, e.seq as window_end, v.seq, v.score, v.prob from ({VIEWS[view]}) v
        join (select key, seq from ({VIEWS[view]}) where seq % {step} = 0 and seq >= {w}) e on v.key = e.key and v.seq > e.seq - {w} and v.seq <= e.seq"""


def upto(view: str, step: int) -> str:
    """Rows of all prefixes of the stream that end at multiples of step."""
    return rowed(view, 1 << 40, step).replace(f"and seq >= {1 << 40}", "")


def timed(view: str, hours: int, every_hours: int) -> str:
    """Rows of the last hours before each multiple of every_hours."""
    return f"""select key, epoch_us(t) as window_end, seq, score, prob from ({VIEWS[view]}) v
        join (select unnest(generate_series(date_trunc('day', min(ts)), max(ts) + interval {max(hours, every_hours)} hour, interval {every_hours} hour)) as t from ({VIEWS[view]}))
        on ts > t - interval {hours} hour and ts <= t"""


def whole(view: str, best: int = 200) -> str:
    """The best rows of each stream."""
    return f"select * from (select key, 0 as window_end, seq, score, prob, row_number() over (partition by key order by score desc, seq) as place_ from ({VIEWS[view]})) where place_ <= {best}"


def walk(rows: str, k: int, deepest: int = 1 << 30) -> str:
    """CTEs: ranked rows i, and cnt, the profile after the i best."""
    step = ", ".join([f"w.cnt[{j}] * (1 - r.prob)" + (f" + w.cnt[{j - 1}] * r.prob" if j > 1 else "") for j in range(1, k + 1)])
    sums = " + ".join(f"cnt[{j}]" for j in range(1, k + 1))
    return f"""with recursive source as ({rows}),
        ranked as materialized (select key, window_end, seq, score, prob, row_number() over (partition by key, window_end order by score desc, seq) as i from source),
        walked as (
            select distinct key, window_end, 0::bigint as i, [{", ".join(["1.0::double"] + ["0.0::double"] * (k - 1))}] as cnt from ranked
            union all
            select r.key, r.window_end, r.i, [{step}] from walked w join ranked r on r.key = w.key and r.window_end = w.window_end and r.i = w.i + 1 where w.i < {deepest}),
        rooms as (select *, {sums} as room from walked),
        scored as (select r.*, w.cnt, w.room, r.prob * w.room as inc from ranked r join rooms w on r.key = w.key and r.window_end = w.window_end and r.i = w.i + 1)"""


def answer(rows: str, semantics: str, k: int, tau: float = 0.3) -> str:
    """key as stream_key, window_end and the answer's columns, of the rows' windows."""
    if semantics == "member":
        return f"""{walk(rows, k)}
            select key as stream_key, window_end, position, seq, score, round(inc, 6) as prob_topk
            from (select *, row_number() over (partition by key, window_end order by round(inc, 9) desc, i) as position from scored) where position <= {k}"""
    if semantics == "threshold":
        return f"""{walk(rows, k)}
            select key as stream_key, window_end, row_number() over (partition by key, window_end order by round(inc, 9) desc, i) as position, seq, score, round(inc, 6) as prob_topk from scored where inc > {tau}"""
    if semantics == "rank_winner":
        return f"""{walk(rows, k)},
            chances as (select key, window_end, rank_no, seq, score, i, prob * cnt[rank_no] as chance from scored, (select unnest(range(1, {k + 1})) as rank_no)),
            best as (select * from (select *, row_number() over (partition by key, window_end, rank_no order by chance desc, i) as place_ from chances where chance > 0) where place_ = 1)
            select key as stream_key, window_end, rank_no, seq, score, round(chance, 6) as prob_rank
            from (select distinct key, window_end, rank_no from chances) left join best using (key, window_end, rank_no)"""
    return f"""with source as ({rows}),
        ranked as materialized (select key, window_end, seq, score, prob, row_number() over (partition by key, window_end order by score desc, seq) as i from source),
        near as (select * from ranked where i <= 60),
        prefixes as (select a.key, a.window_end, a.i as d, c.i, c.seq, c.score, c.prob, row_number() over (partition by a.key, a.window_end, a.i order by c.prob desc, c.i) <= {k} as chosen
            from near a join near c on a.key = c.key and a.window_end = c.window_end and c.i <= a.i where a.i >= {k}),
        weights as (select key, window_end, d, sum(case when chosen then ln(prob) when prob < 1 then ln(1 - prob) else -1e300 end) as weight from prefixes group by all),
        best as (select key, window_end, arg_max(d, round(weight, 10) - d * 1e-12) as d, max(weight) as weight from weights group by all)
        select p.key as stream_key, p.window_end, row_number() over (partition by p.key, p.window_end order by p.i) as position, seq, score, round(exp(weight), 6) as prob_vector
        from prefixes p join best on p.key = best.key and p.window_end = best.window_end and p.d = best.d where chosen and weight > -1e299"""


def static(view: str, semantics: str, k: int, tau: float = 0.3, best: int = 200) -> str:
    """The answer of each stream from its best rows, which fails where a row beyond them might belong to it.

    Such a row is among the k best, at one rank or in a vector with at most the chance that fewer than k rows above it
    exist, which is the room after the best rows; so it cannot belong to the answer once all answered chances are over that.
    """
    column, read = {"member": "prob_topk", "threshold": "prob_topk", "rank_winner": "prob_rank", "vector": "prob_vector"}[semantics], 60 if semantics == "vector" else best
    least = str(tau) if semantics == "threshold" else f"(select min({column}) from found f where f.stream_key is not distinct from p.key)"
    return f"""with found as (select *, true as found_ from ({answer(whole(view, best), semantics, k, tau)})),
        ends as (select key, min(room) as room from ({walk(whole(view, read), k)} select key, room from rooms) group by key),
        proof as (select key, room, n from ends join (select key, count(*) as n from ({VIEWS[view]}) group by key) using (key))
        select f.* exclude (window_end, found_) from proof p left join found f on f.stream_key is not distinct from p.key
        where case when p.n <= {read} or p.room < {least} then f.found_ else error('rows beyond the best might belong to the answer') end"""


def admitted_at(k: int) -> str:
    """CTE over scored and rooms: d, the size of the compact set of the k most probable members."""
    return f"""sizes as (
            select a.key, a.window_end, min(a.i) as d from rooms a
            join scored c on a.key = c.key and a.window_end = c.window_end and c.i <= a.i and c.inc >= a.room * (1 - 1e-12) group by a.key, a.window_end, a.i having count(*) >= {k}),
        smallest as (select key, window_end, min(d) as d from sizes group by all)"""


def compact_sizes(view: str, ks: list[int], best: int = 300) -> str:
    """k and the size of the most-probable-members compact set of the whole view."""
    parts = [f"({walk(whole(view, best), k)}, {admitted_at(k)} select {k} as k, min(d) as compact_size from smallest)" for k in ks]
    return " union all ".join(parts)


def stored(view: str, w: int, k: int, step: int, method: str) -> str:
    """State sizes at checkpoints, from the compact sets of all suffixes of each window."""
    ends = f"select key, seq as e from ({VIEWS[view]}) where seq % {step} = 0 and seq >= {w}"
    suffixes = f"""select v.key, e.e * 1000000 + s.n as window_end, v.seq, v.score, v.prob from ({VIEWS[view]}) v join ({ends}) e on v.key = e.key, (select unnest(range(1, {w + 1})) as n) s
        where v.seq > e.e - s.n and v.seq <= e.e"""
    tail = f"""
        members as (select s.key, s.window_end, r.seq, r.i, d from smallest s join ranked r on s.key = r.key and s.window_end = r.window_end and r.i <= s.d),
        sets as (select key, window_end // 1000000 as e, window_end % 1000000 as n, any_value(d) as d, min(seq) as oldest, list(seq order by i) as seqs from members group by key, window_end),
        distinct_sets as (select key, e, seqs, any_value(d) as d, any_value(oldest) as oldest from sets group by key, e, seqs),
        pools as (select key, e, coalesce(e - max(oldest), {w}) as pool, count(oldest) as sets, coalesce(sum(d), 0) as total from (select key, e from ({ends})) left join distinct_sets using (key, e) group by key, e),
        window_set as (select key, e, d from sets where n = {w}),
        deltas as (
            select key, e, sum(case when before is null then len(seqs) else len(list_filter(seqs, lambda x: not list_contains(before, x))) + len(list_filter(before, lambda x: not list_contains(seqs, x))) end) as total
            from (select *, lag(seqs) over (partition by key, e order by oldest desc) as before from distinct_sets) group by key, e),
        summary as (
            select p.key, p.e, p.sets, {"p.pool + p.total" if method == "set_queue" else "p.pool + coalesce(deltas.total, 0) + case when p.sets > 1 then coalesce(s.d, 0) else 0 end" if method == "delta_queue" else str(w)} as rows_stored, (coalesce(s.d, {w}) + 1) * {k} as cells
            from pools p left join window_set s using (key, e) left join deltas using (key, e))
        select key as stream_key, '{method}' as method, {k} as k, {w} as w, e as window_end, rows_stored::bigint as rows_stored, cells, (6 * rows_stored + 4 * cells)::bigint as space_bytes,
            {"1" if method == "full_window" else "sets"} as sets from summary"""
    return f"{walk(suffixes, k)}, {admitted_at(k)}, {tail}"


def worlds(view: str, n: int, k: int) -> str:
    """Chance of each of the n best rows to be among the k best of a world, over all worlds."""
    return f"""with best as (select seq, score, prob, row_number() over (order by score desc, seq) as i from (select * from ({VIEWS[view]}) order by score desc, seq limit {n})),
        world as (select unnest(range(1 << {n})) as mask),
        rows_ as (select mask, seq, score, prob, i, (mask >> (i - 1)) & 1 = 1 as there from world, best),
        weighed as (select *, product(case when there then prob else 1 - prob end) over (partition by mask) as weight, sum(case when there then 1 else 0 end) over (partition by mask order by i) as place_ from rows_)
        select seq, score, round(sum(case when there and place_ <= {k} then weight else 0 end), 6) as prob_topk, count(*) as worlds from weighed group by seq, score"""
