"""The same steps as DuckDB SQL, for checks: chains of common table expressions over the given tables."""

from __future__ import annotations

from linkrisk.operators.features import FEATURES
from linkrisk.operators.seeds import SPAM_TERMS

ALPHA, PHI = 0.85, 1e-3
#: Every LOOK rounds: stop when no vector's L1 change reaches TOL, or after MOST rounds.
TOL, LOOK, MOST = 1e-6, 10, 200
VECTORS = (("pr", "jp"), ("white", "jw"), ("spam", "js"))

RAW = {
    "trade": """select distinct (year(o_orderdate) - 1998)::int snap, case when l_returnflag = 'R' then 'S' || l_suppkey else 'C' || o_custkey end src,
  case when l_returnflag = 'R' then 'C' || o_custkey else 'S' || l_suppkey end dst
  from orders join lineitem on o_orderkey = l_orderkey where year(o_orderdate) between 1998 and 2000""",
    "handoff": """select distinct snap, src, dst from (select *, lead(src) over (partition by k, snap order by ts, event_id) dst from
  (select event_id, ts, 'U' || user_id src, cast(json_extract(props, '$.k') as bigint) k, floor((day(ts) - 1) / 10)::int snap from events) where snap < 3) where dst is not null and src <> dst""",
    "web": """select distinct unnest(generate_series(born, 2))::int snap, src, dst from (
  select src, dst, min(born) born from (select floor(l.page_id * 3 / (select max(page_id) + 1 from pages))::bigint born, l.host src, f.first_host dst from
    (select page_id, lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1)) host, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) path from pages) l
    join (select path, arg_min(host, page_id) first_host from (select page_id, lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1)) host,
      unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) path from pages) where host <> '' group by path) f using (path) where l.host <> '') where src <> dst group by src, dst)""",
}
#: The web graph has no component of over 100 hosts besides the core, so its spam seeds are stated by keywords.
SEEDS = {
    "web": (f"select snap, node from nodes where node like '%.org'", f"select snap, node from nodes where regexp_matches(node, '{'|'.join(SPAM_TERMS)}')"),
    "trade": (
        "select snap, node from nodes where node in (select 'C' || c_custkey from customer where c_mktsegment = 'BUILDING' and c_acctbal > 8000)",
        "select snap, node from nodes where node in (select 'C' || c_custkey from customer where c_mktsegment = 'HOUSEHOLD' and c_custkey % 2 = 0)",
    ),
    "handoff": tuple(
        f"""select snap, node from nodes where node in (select node from (select 'U' || user_id node, row_number() over (order by share desc, user_id) r, count(*) over () n from
  (select user_id, count(*) filter (event_type = '{kind}') / count(*) share from events where day(ts) <= 10 group by user_id)) where r * {part} <= n + {part - 1})"""
        for kind, part in (("purchase", 20), ("error", 10))
    ),
}


def _floored(column: str, seeds: str) -> str:
    return f"ln(greatest({column}, {PHI} * {seeds} / (n_nodes::double * n_nodes)))"


def _rounds(rounds: int | None) -> str:
    """All rounds by recursion: every step sums the shares of the last scores and measures the change."""
    names = [v for v, _ in VECTORS]
    sums = ", ".join(f"{ALPHA} * coalesce(sum(r.{v} * share), 0) + {1 - ALPHA} * any_value({j}) {v}" for v, j in VECTORS)
    new = f"select j.snap, j.node, {sums} from jumps j left join shares s on s.snap = j.snap and s.dst = j.node left join rounds r on r.snap = s.snap and r.node = s.src group by j.snap, j.node"
    more = f"o.k < {rounds}" if rounds else f"o.k < {MOST} and (o.gone >= {TOL} or o.k % {LOOK} <> 0)"
    return f"""select 0, snap, node, {", ".join(f"{j}::double" for _, j in VECTORS)}, 1e9::double from jumps union all
  select k, snap, node, {", ".join(names)}, greatest({", ".join(f"sum(d_{v}) over ()" for v in names)}) from (
    select o.k + 1 k, o.snap, o.node, {", ".join(f"n.{v}, abs(n.{v} - o.{v}) d_{v}" for v in names)} from rounds o join ({new}) n on n.snap = o.snap and n.node = o.node where {more})"""


def steps(graph: str, rounds: int | None = None) -> list[tuple[str, str]]:
    """(name, query) of every step in order; later ones use earlier ones. rounds: so many instead of all to the fixed point."""
    white, spam = SEEDS[graph]
    out = [
        ("raw", RAW[graph]),
        ("alive", "select src node from raw where snap = 2 union select dst from raw where snap = 2"),
        ("edges", "select snap, src, dst from raw where src in (select node from alive) and dst in (select node from alive)"),
        ("nodes", "select distinct snap, unnest([src, dst]) node from edges"),
        ("bad", spam),
        ("good", f"{white} except select snap, node from bad"),
        ("sizes", "select snap, count(*) n_nodes, (select count(*) from good g where g.snap = n.snap) n_white, (select count(*) from bad b where b.snap = n.snap) n_spam from nodes n group by snap"),
        ("jumps", "select n.snap, n.node, 1 / n_nodes jp, case when g.node is null then 0 else 1 / n_nodes end jw, case when b.node is null then 0 else 1 / n_nodes end js from nodes n join sizes using (snap) left join good g using (snap, node) left join bad b using (snap, node)"),
        ("shares", "select snap, src, dst, 1 / count(*) over (partition by snap, src) share from edges"),
        ("rounds(k, snap, node, pr, white, spam, gone)", _rounds(rounds)),
        ("reached", "select snap, node, pr, white, spam from rounds where k = (select max(k) from rounds)"),
    ]
    ratio = f"{_floored('white', 'n_white')} - {_floored('spam', 'n_spam')} - (ln(n_white) - ln(n_spam))"
    splits = ", ".join(f"count(*) filter (rt_@ {op} 0) ^_{s}_n, coalesce(sum(abs(rt_@)) filter (rt_@ {op} 0), 0) ^_{s}_sum, coalesce(avg(abs(rt_@)) filter (rt_@ {op} 0), 0) ^_{s}_avg" for s, op in (("w", ">="), ("s", "<")))
    measured = [c for c in FEATURES if c[:2] in ("o_", "i_")]
    out += [
        ("trust0", f"select r.*, n_nodes, n_white, n_spam, case when n_white = 0 or n_spam = 0 or (white = 0 and spam = 0) then 0 else {ratio} end rt0 from reached r join sizes using (snap)"),
        ("trust", "select * exclude (rt0), case when abs(rt0) < 1e-12 then 0 else rt0 end rt from trust0"),
        ("enriched", "select e.*, a.rt rt_src, a.white white_src, a.spam spam_src, b.rt rt_dst, b.white white_dst, b.spam spam_dst from edges e join trust a on a.snap = e.snap and a.node = e.src join trust b on b.snap = e.snap and b.node = e.dst"),
        ("outs", f"select snap, src node, {splits.replace('@', 'dst').replace('^', 'o')}, bool_or(rt_dst < 0 and white_dst < white_src and spam_dst > spam_src) has_witness from enriched group by all"),
        ("ins", f"select snap, dst node, {splits.replace('@', 'src').replace('^', 'i')} from enriched group by all"),
        ("feat0", f"select t.*, {', '.join(f'coalesce({c}, 0) {c}' for c in measured)}, coalesce(has_witness, false) has_witness from trust t left join outs using (snap, node) left join ins using (snap, node)"),
        ("feat", "select *, case when rt >= 0 and has_witness then o_w_sum / (o_w_n + 11.0) * (o_s_sum / (o_s_n + 11.0)) else 0 end hijack from feat0"),
        ("spam_out", "select snap, src node, count(*) n from enriched where rt_dst < 0 group by all"),
        ("seen", "select distinct snap, unnest([src, dst]) node from edges"),
    ]
    for t in (0, 1):
        out.append((f"grown{t}", f"select {t} t0, p.node, coalesce(a.n, 0) n_before, coalesce(b.n, 0) n_after, coalesce(b.n, 0) - coalesce(a.n, 0) growth from (select node from seen where snap in ({t}, {t + 1}) group by node having count(*) = 2) p left join spam_out a on a.node = p.node and a.snap = {t} left join spam_out b on b.node = p.node and b.snap = {t + 1}"))
    return out


def query(graph: str, select: str, upto: str | None = None, rounds: int | None = None) -> str:
    """A statement of a graph's steps and a final select."""
    parts = []
    for name, body in steps(graph, rounds):
        parts.append(f"{name} as {'' if '(' in name else 'materialized '}({body})")
        if name == upto:
            break
    return "with recursive " + ",\n".join(parts) + "\n" + select
