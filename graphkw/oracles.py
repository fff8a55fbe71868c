"""DuckDB SQL of the registered queries, assembled from shared common table expressions."""

from __future__ import annotations

import re

E10 = 10_000_000_000  # packs (cost, depth) into one comparable number


def hexnum(x: str) -> str:
    return f"cast(('0x' || substr(md5({x}), 1, 8)) as bigint)"


def weighted(pairs: str, name: str = "edges") -> str:
    return f"{name} as (select a, b, {hexnum("a || '|' || b")} % 1000000 + 1 w from (select distinct least(x, y) a, greatest(x, y) b from {pairs} where y is not null and x <> y))"


ARCS = "arcs as (select a src, b dst, w from edges union all select b, a, w from edges)"
EVENTS = "e as (select 'e' || event_id node, event_id, ts, user_id, event_type, json_extract_string(props, '$.k') k, 'u' || user_id || '_' || strftime(ts, '%Y%m%d') ud from events)"
G1 = ",\n".join([
    EVENTS,
    "p as (select node x, lead(node) over (order by ts, event_id) y from e union all select node, ud from e)",
    weighted("p"),
    "kws as (select node, event_type kw from e where event_type is not null union select node, 'k' || k from e where k is not null)",
    "nodes as (select node, 'event' kind, event_id ord from e union all select ud, 'user_day', min(event_id) from e group by 1)",
    ARCS,
])
G1B = ",\n".join([EVENTS, "p as (select node x, lead(node) over (order by ts, event_id) y from e union all select node, lead(node) over (partition by user_id order by ts, event_id) from e)", weighted("p")])
TRADE = """li as (select distinct l_orderkey, l_partkey, l_suppkey, l_linenumber from lineitem),
base as (select 'o' || o_orderkey x, 'c' || o_custkey y from orders union all select 'c' || c_custkey, 'n' || c_nationkey from customer union all select 's' || s_suppkey, 'n' || s_nationkey from supplier union all select 'n' || n_nationkey, 'r' || n_regionkey from nation)"""
G2 = f"{TRADE}, p as (select * from base union all select 'o' || l_orderkey, 'p' || l_partkey from li union all select 'o' || l_orderkey, 's' || l_suppkey from li), {weighted('p')}"
LINE = "'l' || l_orderkey || '_' || l_partkey || '_' || l_suppkey || '_' || l_linenumber"
G3 = f"{TRADE}, p as (select * from base union all select 'o' || l_orderkey, {LINE} from li union all select {LINE}, 'p' || l_partkey from li union all select {LINE}, 's' || l_suppkey from li), {weighted('p')}"
G5 = f"""p as (select 'g' || page_id x, 'h' || unnest(list_distinct(regexp_extract_all(html, 'href="([^"]*)"', 1))) y from pages union all select 'g' || page_id, 'd' || regexp_extract(url, '://([^/]*)', 1) from pages), {weighted('p')}"""
G6 = f"""t as (select 't' || conv_id || '_' || turn node, 'v' || conv_id up, conv_id, turn from conversations),
p as (select node x, lead(node) over (partition by conv_id order by turn) y from t union all select node, up from t union all select 'x' || doc_id, 'y' || source from documents), {weighted('p')}"""


def asked(queries: dict[int, str]) -> str:
    rows = ", ".join(f"({q}, {s}, '{w}')" for q, t in queries.items() for s, w in enumerate(t.split()))
    return f"q(qid, slot, kw) as (values {rows}), m as (select qid, count(*) m, bit_or(1 << slot) full_mask from q group by 1)"


def distances(kws: str = "select distinct kw from q", limit: int | None = None) -> str:
    stop = "" if limit is None else f" and n.dist <= {limit}"
    return f"""d(label, node, dist) using key (label, node) as (
  select kw, node, 0::bigint from kws where kw in ({kws})
  union
  select n.label, n.node, n.dist from (select d.label, arcs.dst node, min(d.dist + arcs.w) dist from d join arcs on d.node = arcs.src group by 1, 2) n
  left join recurring.d r on r.label = n.label and r.node = n.node where (r.dist is null or n.dist < r.dist){stop})"""


def paths(k: int, source: str = "d") -> str:
    return f"""pa as (select q.qid, node root, sum(dist)::bigint score, max(dist) depth from {source} join q on q.kw = label join m on m.qid = q.qid group by q.qid, node, m.m having count(*) = m.m),
ans as (select * from (select qid, row_number() over (partition by qid order by score, depth, root) rank, root, score, depth from pa) where rank <= {k})"""


def steiner(k: int, bound: int | None = None, seeds: str = "select q.qid, kws.node, 1 << q.slot mask from kws join q using (kw)") -> str:
    stop = "" if bound is None else f" and n.v // {E10} <= {bound}"
    return f"""s(qid, node, mask, v) using key (qid, node, mask) as (
  select qid::bigint, node, mask::bigint, 0::bigint from ({seeds})
  union
  select n.qid, n.node, n.mask, n.v from (select qid, node, mask, min(v) v from (
    select s.qid, arcs.dst node, s.mask, s.v + arcs.w * {E10} + arcs.w v from s join arcs on s.node = arcs.src
    union all
    select s.qid, s.node, s.mask | o.mask, (s.v // {E10} + o.v // {E10}) * {E10} + greatest(s.v % {E10}, o.v % {E10}) from s join recurring.s o on o.qid = s.qid and o.node = s.node and (o.mask & s.mask) = 0) group by 1, 2, 3) n
  left join recurring.s r on r.qid = n.qid and r.node = n.node and r.mask = n.mask where (r.v is null or n.v < r.v){stop}),
ans as (select * from (select s.qid, row_number() over (partition by s.qid order by v, node) rank, node root, v // {E10} score, v % {E10} depth from s join m on m.qid = s.qid and s.mask = m.full_mask) where rank <= {k})"""


def cores(n: int) -> str:
    return f"cores as (select node, cast(ord * {n} // (select max(ord) + 1 from nodes) as integer) bid from nodes)"


def halo(tau: int) -> str:
    return f"""h(bid, node, dist) using key (bid, node) as (
  select bid, node, 0::bigint from cores
  union
  select n.bid, n.node, n.dist from (select h.bid, arcs.dst node, min(h.dist + arcs.w) dist from h join arcs on h.node = arcs.src group by 1, 2) n
  left join recurring.h r on r.bid = n.bid and r.node = n.node where (r.dist is null or n.dist < r.dist) and n.dist <= {tau})"""


BARCS = "barcs as (select x.bid, src, dst, w from arcs join h x on x.node = src join h y on y.node = dst and y.bid = x.bid)"


def block_steiner(k: int, bound: int | None = None) -> str:
    stop = "" if bound is None else f" and n.v // {E10} <= {bound}"
    return f"""s(qid, bid, node, mask, v) using key (qid, bid, node, mask) as (
  select q.qid::bigint, h.bid, h.node, (1 << q.slot)::bigint, 0::bigint from h join kws using (node) join q using (kw)
  union
  select n.qid, n.bid, n.node, n.mask, n.v from (select qid, bid, node, mask, min(v) v from (
    select s.qid, s.bid, b.dst node, s.mask, s.v + b.w * {E10} + b.w v from s join barcs b on s.node = b.src and s.bid = b.bid
    union all
    select s.qid, s.bid, s.node, s.mask | o.mask, (s.v // {E10} + o.v // {E10}) * {E10} + greatest(s.v % {E10}, o.v % {E10}) from s join recurring.s o on o.qid = s.qid and o.bid = s.bid and o.node = s.node and (o.mask & s.mask) = 0) group by 1, 2, 3, 4) n
  left join recurring.s r on r.qid = n.qid and r.bid = n.bid and r.node = n.node and r.mask = n.mask where (r.v is null or n.v < r.v){stop}),
ans as (select * from (select s.qid, row_number() over (partition by s.qid order by v, s.node) rank, s.node root, v // {E10} score, v % {E10} depth from s join m on m.qid = s.qid and s.mask = m.full_mask join cores c on c.node = s.node and c.bid = s.bid) where rank <= {k})"""


def block_paths(k: int) -> str:
    return f"""bd(label, bid, node, dist) using key (label, bid, node) as (
  select kw, h.bid, h.node, 0::bigint from h join kws using (node) where kw in (select kw from q)
  union
  select n.label, n.bid, n.node, n.dist from (select bd.label, bd.bid, b.dst node, min(bd.dist + b.w) dist from bd join barcs b on bd.node = b.src and bd.bid = b.bid group by 1, 2, 3) n
  left join recurring.bd r on r.label = n.label and r.bid = n.bid and r.node = n.node where r.dist is null or n.dist < r.dist),
own as (select bd.label, bd.node, bd.dist from bd join cores c on c.node = bd.node and c.bid = bd.bid),
{paths(k, 'own')}"""


def samples(m: int, s: int, first: int = 0, seed: int = 42) -> str:
    return f"""voc as (select kw, row_number() over (order by kw) - 1 pos from (select distinct kw from kws)),
draws as (select i qid, j, {hexnum(f"'{seed}/' || i || '/' || j")} % (select count(*) from voc) pos from range({first}, {first + s}) t(i), range({4 * m}) u(j)),
sl as (select qid, kw, row_number() over (partition by qid order by j) - 1 slot from (select qid, kw, min(j) j from draws join voc using (pos) group by 1, 2)),
q as (select qid, slot, kw from sl where slot < {m} and qid in (select qid from sl where slot = {m - 1})),
m as (select qid, count(*) m, bit_or(1 << slot) full_mask from q group by 1)"""


#: Tables that recursive terms read again and again; DuckDB would otherwise inline their definitions.
KEPT = ("edges", "arcs", "kws", "nodes", "cores", "barcs", "q", "m")


def sql(*ctes: str, body: str) -> str:
    text = ",\n".join(ctes)
    for name in KEPT:
        text = re.sub(rf"(^|[\s,]){name}(\([a-z, ]*\))? as \(", lambda m: m[0].replace(" as (", " as materialized ("), text)
    return "with recursive " + text + "\n" + body


ANSWERS = "select qid, cast(rank as integer) rank, root, score, depth from ans"
