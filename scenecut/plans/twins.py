"""The same steps in DuckDB SQL, as WITH chains: each function gives the text of the tables that a query's SQL stands on."""

from __future__ import annotations

from functools import reduce

SLOTS = [f"h = {k}" for k in range(8)] + [f"s = {k}" for k in range(4)] + [f"v = {k}" for k in range(4)]


def overlap(h1: str, n1: str, h2: str, n2: str) -> str:
    terms = " + ".join(f"least({h1}[{k}] * {n2}, {h2}[{k}] * {n1})" for k in range(1, 17))
    return f"(({terms}) / nullif(cast(3 * {n1} * {n2} as double), 0))"


def _histogram(pixels: int, apart: bool = False) -> tuple[str, str]:
    if pixels == 1:
        return "1::bigint", "[" + ", ".join(f"case when {c} then 1::bigint else 0::bigint end" for c in SLOTS) + "]"
    w = f"over (partition by film_id{', shot_key' if apart else ''} order by frame_no rows between {pixels - 1} preceding and current row)"
    return f"count(*) {w}", "[" + ", ".join(f"cast(sum(case when {c} then 1 else 0 end) {w} as bigint)" for c in SLOTS) + "]"


def _frames(px: str, pixels: int, fps: float, keep: str = ", shot_key, scene_key", apart: bool = False) -> str:
    n, hist = _histogram(pixels, apart)
    return f"{px},\nframes as (select film_id, frame_no, frame_no / {fps}::double as t_sec, {n} as n_px, {hist} as hist{keep} from px)"


WORD_PIXEL = "cast(ascii(word) % 8 as int) as h, cast(least((length(word) - 1) // 3, 3) as int) as s, cast(ascii(right(word, 1)) % 4 as int) as v"


def talk(apart: bool = False) -> str:
    return _frames(
        f"""px as (
select conv_id // 10 as film_id, row_number() over (partition by conv_id // 10 order by conv_id, turn, pos) - 1 as frame_no, {WORD_PIXEL},
    conv_id || '/' || turn as shot_key, cast(conv_id as varchar) as scene_key
from (select conv_id, turn, unnest(ws) as word, unnest(generate_series(1, len(ws))) as pos
    from (select conv_id, turn, [x for x in regexp_split_to_array(coalesce(text, ''), '[ \\t\\r\\n]+') if x <> ''] as ws from conversations)))""",
        16, 2.5, apart=apart,
    )


def planted(films: str = "true", paced: bool = False, irregular: bool = False, pooled: int = 1, pixels: int = 1, apart: bool = False) -> str:
    pace = "case when brand % 2 = 0 then v else 0 end, " if paced else ""
    px = f"""px0 as (
select l_suppkey // {pooled} as film_id, cast(regexp_extract(p_brand, '(\\d+)$', 1) as int) as brand, cast(least(floor((l_quantity - 1) / 12.5), 3) as int) as quart,
    cast(least(floor(round(l_discount * 100) / 3), 3) as int) as v, l_orderkey, l_linenumber, l_partkey, l_shipdate, l_suppkey
from lineitem join part on l_partkey = p_partkey where {films}
), px1 as (
select *, row_number() over (partition by film_id order by brand, quart, {pace}l_orderkey, l_linenumber, l_partkey, l_shipdate, l_suppkey) - 1 as frame_no from px0"""
    if irregular:
        px += """
), px2 as (
select *, row_number() over (partition by film_id, brand order by frame_no) - 1 as nth, count(*) over (partition by film_id, brand) as n, 3 + 7 * brand % 9 as size from px1
), px3 as (select *, least(nth // size, (n - 1) // size - case when n % size = 1 and n > size then 1 else 0 end) as part_no from px2"""
    source, part_no = ("px3", "part_no") if irregular else ("px1", "quart")
    px += f"""
), px as (select film_id, frame_no, cast(brand % 8 as int) as h, quart as s, v, brand || '/' || {part_no} as shot_key, cast(brand as varchar) as scene_key from {source})"""
    return _frames(px, pixels, 1.0, apart=apart)


def ticks(films: str = "true") -> str:
    return _frames(
        f"""px as (
select user_id as film_id, row_number() over (partition by user_id order by ts, event_id) - 1 as frame_no,
    case event_type when 'view' then 0 when 'click' then 1 when 'signup' then 2 when 'purchase' then 3 when 'error' then 4 else 5 end as h,
    case when value < 20 then 0 when value < 50 then 1 when value < 100 then 2 else 3 end as s,
    least(coalesce(cast(regexp_extract(props, '"k": *(\\d+)', 1) as int), 0) // 25, 3) as v from events where {films})""",
        16, 1.0, "",
    )


def orders() -> str:
    return _frames(
        """px as (
select o_custkey % 64 as film_id, row_number() over (partition by o_custkey % 64 order by o_orderdate, o_orderkey) - 1 as frame_no,
    cast(o_orderpriority[1] as int) - 1 as h, case o_orderstatus when 'F' then 0 when 'O' then 1 else 2 end as s, cast(least(floor(o_totalprice / 125000), 3) as int) as v,
    strftime(o_orderdate, '%Y-%m') as shot_key, strftime(o_orderdate, '%Y') as scene_key from orders)""",
        1, 1.0,
    )


SIM = f"""sims as (
select *, {overlap('ph', 'pn', 'hist', 'n_px')} as sim_prev from (
    select *, lag(hist) over (partition by film_id order by frame_no) as ph, lag(n_px) over (partition by film_id order by frame_no) as pn from frames))"""

GIVEN = """marked as (
select *, cast(sum(ch) over (partition by film_id order by frame_no) as int) as shot_no from (
    select *, case when lag(shot_key) over (partition by film_id order by frame_no) <> shot_key then 1 else 0 end as ch from sims))"""


def marked(opens: str, name: str = "marked") -> str:
    return f"""{name} as (
select *, cast(sum(case when {opens} then 1 else 0 end) over (partition by film_id order by frame_no) as int) as shot_no from sims)"""


SHOTS = """bounds as (
select film_id, shot_no, min(frame_no) as a, max(frame_no) as b, (min(frame_no) + max(frame_no)) // 2 as m, count(*) as n_frames from marked group by all
), act as (
select film_id, shot_no, coalesce(sum(case when rn > 1 then 1 - sim_prev end) / nullif(count(case when rn > 1 then 1 end), 0), 0) as activity,
    coalesce(sum(case when rn > 1 then 1 - sim_prev end) / count(*), 0) as activity_frames
from (select *, row_number() over (partition by film_id, shot_no order by frame_no) as rn from marked) group by all
), shots as (
select t.*, activity, activity_frames, hist as kh, n_px as kn from bounds t join act using (film_id, shot_no) join (select film_id, frame_no as m, hist, n_px from marked) using (film_id, m)
), sigma as (
select film_id, greatest(stddev_pop(n_frames), 1.0) as sigma, cast(count(*) as int) as n_shots from shots group by film_id)"""


def decay(kind: str = "gauss", d: float = 20.0) -> str:
    z = "((y.m - x.m) / sigma)"
    return {"gauss": f"exp(-({z} * {z}) / {d})", "laplace": f"exp(-{z} / {d})", "linear": f"greatest(0.0, 1 - {z} / {d})", "none": "1.0"}[kind]


def edges(kind: str = "gauss", d: float = 20.0, weights: tuple[float, ...] = (1.0, 1.0), where: str = "true") -> str:
    """pairs, report and edges; where: which pairs of report are edges (delta and sigma are known)."""
    length = f" + {weights[2]} * length" if len(weights) > 2 else ""
    return f"""pairs as (
select x.film_id, x.shot_no as i, y.shot_no as j, y.m - x.m as delta, sigma, {decay(kind, d)} as decay, {overlap('x.kh', 'x.kn', 'y.kh', 'y.kn')} as colour,
    case when x.activity + y.activity = 0 then 1.0 else 2 * least(x.activity, y.activity) / (x.activity + y.activity) end as activity,
    2.0 * least(x.n_frames, y.n_frames) / (x.n_frames + y.n_frames) as length
from shots x join shots y on x.film_id = y.film_id and x.shot_no < y.shot_no join sigma on sigma.film_id = x.film_id
), report as (select * exclude sigma, {weights[0]} * colour + {weights[1]} * activity{length} as content from pairs
), edges as (select film_id, i, j, decay * content as w, decay * avg(content) over (partition by film_id) as w0 from report join sigma using (film_id) where {where})"""


def in_band(eps: float, d: float = 20.0) -> str:
    return f"delta <= sigma * sqrt({d}::double * ln(2 / {eps}::double))"


def curve(segments: str, name: str = "curve", criterion: str = "ncut", loop: float = 0.0, scope: str = "segment") -> str:
    score = {
        "ncut": "coalesce(cut / nullif(assoc_l, 0), 1) + coalesce(cut / nullif(assoc_r, 0), 1)", "mincut": "cut", "avgcut": "cut / (shot_no - lo + 1) + cut / (hi - shot_no)",
        "minmax": "coalesce(cut / nullif(round(assoc_l - cut, 12), 0), 1) + coalesce(cut / nullif(round(assoc_r - cut, 12), 0), 1)",
    }[criterion]
    deg = "(select film_id, shot_no, sum(w) as w from (select film_id, i as shot_no, w from edges union all select film_id, j, w from edges) group by all)"
    extra = f" left join {deg} whole on whole.film_id = p.film_id and whole.shot_no = p.shot_no" if scope == "film" else ""
    base = "coalesce(whole.w, 0)" if scope == "film" else "coalesce(sum(e.w), 0)"
    group = " group by p.film_id, p.lo, p.hi, p.depth, p.shot_no" + (", whole.w" if scope == "film" else "")
    return f"""{name}_p as (select g.film_id, g.lo, g.hi, g.depth, t.shot_no from ({segments}) g join shots t on t.film_id = g.film_id and t.shot_no between g.lo and g.hi
), {name}_s as (
select p.film_id, p.lo, p.hi, p.depth, p.shot_no, coalesce(sum(case when e.fwd then e.w else -e.w end), 0) as net, {base} + {loop} as deg
from {name}_p p left join (select film_id, i as shot_no, j as other, w, true as fwd from edges union all select film_id, j, i, w, false from edges) e
    on e.film_id = p.film_id and e.shot_no = p.shot_no and e.other between p.lo and p.hi{extra}{group}
), {name} as (
select film_id, lo, hi, depth, shot_no as k, cut, assoc_l, assoc_r, {score} as score from (
    select *, total - assoc_l as assoc_r from (
        select *, sum(net) over w as cut, sum(deg) over w as assoc_l, sum(deg) over (partition by film_id, lo, hi, depth) as total from {name}_s
        window w as (partition by film_id, lo, hi, depth order by shot_no rows unbounded preceding))) where shot_no < hi
), {name}_best as (
select film_id, lo, hi, depth, min({{'s': round(score, 12), 'k': k}}) as b from {name} group by all)"""


ROOT = "select film_id, cast(min(shot_no) as int) as lo, cast(max(shot_no) as int) as hi, 0 as depth from shots group by film_id"

TRUTH = """truth as (
select film_id, cast(row_number() over (partition by film_id order by frame_no) as int) as scene_no, frame_no as start_frame, scene_key as title, 'table' as source from (
    select *, lag(scene_key) over (partition by film_id order by frame_no) as was from frames) where was is null or was <> scene_key)"""


def scenes(opens: str, source: str = "shots", name: str = "scenes") -> str:
    """Scenes of shots, a new one where `opens` holds (never before the first)."""
    return f"""{name}_f as (select *, case when ({opens}) and lag(shot_no) over (partition by film_id order by shot_no) is not null then 1 else 0 end as o from {source}
), {name}_n as (select *, cast(1 + sum(o) over (partition by film_id order by shot_no) as int) as scene_no from {name}_f
), {name} as (select film_id, scene_no, min(shot_no) as first_shot, max(shot_no) as last_shot from {name}_n group by all)"""


def links(threshold: float, lookahead: int | None) -> str:
    reach = "" if lookahead is None else f" and y.shot_no <= x.shot_no + {lookahead}"
    return f"""links as (
select x.film_id, x.shot_no, max(y.shot_no) as far from shots x join shots y on x.film_id = y.film_id and y.shot_no > x.shot_no{reach}
where {overlap('x.kh', 'x.kn', 'y.kh', 'y.kn')} >= {threshold} group by all
), reached as (
select s.film_id, s.shot_no, max(coalesce(far, s.shot_no)) over (partition by s.film_id order by s.shot_no rows between unbounded preceding and 1 preceding) as reach
from shots s left join links l on l.film_id = s.film_id and l.shot_no = s.shot_no), """ + scenes("reach < shot_no", "reached")


#: Earliest-free matching of found and true starts, both without repeats, as a recursion along each film.
def matches(tolerance: float) -> str:
    return f"""tl as (select film_id, list(start_frame order by start_frame) as ts from truth group by film_id
), fl as (select film_id, list(start_frame order by start_frame) as fs from found group by film_id
), walk as (
select film_id, ts, fs, 1 as ti, 1 as fi, null::bigint as truth_frame, null::bigint as found_frame from tl join fl using (film_id)
union all
select film_id, ts, fs,
    case when fs[fi] < ts[ti] - {tolerance} then ti else ti + 1 end, case when fs[fi] > ts[ti] + {tolerance} then fi else fi + 1 end,
    case when abs(fs[fi] - ts[ti]) <= {tolerance} then ts[ti] end, case when abs(fs[fi] - ts[ti]) <= {tolerance} then fs[fi] end
from walk where ti <= len(ts) and fi <= len(fs)
), matched as (select film_id, truth_frame, found_frame from walk where truth_frame is not null)"""


def tree(limit: str = "b.s < 1.0", min_shots: int = 1, loop: float = 0.0, name: str = "tree") -> str:
    """The whole recursion: {name}(film_id, lo, hi, depth, and of the split it came from plo, phi, pk, pscore); {name}_seg(film_id, lo, hi, depth, ncut, cut_at).

    A step scores all splits of all segments of the step before by running sums along them. limit: when the best split b (score s after shot k, n: its score with weights w0) is made.
    """
    part = lambda c, a: f"coalesce({c} / nullif({a}, 0), 1)"
    score = lambda x: f"round({part(f'cut{x}', f'side{x}')} + {part(f'cut{x}', f'whole{x} - side{x}')}, 12)"
    sums = ", ".join(f"sum(net{x}) over w as cut{x}, sum(deg{x}) over w as side{x}, sum(deg{x}) over (partition by film_id, lo, hi) as whole{x}" for x in ("", "0"))
    ends = ", ".join(f"coalesce(sum(case when e.fwd then e.w{x} else -e.w{x} end), 0) as net{x}, coalesce(sum(e.w{x}), 0) + {loop} as deg{x}" for x in ("", "0"))
    return f"""{name}_ways as (select film_id, i as shot_no, j as other, w, w0, true as fwd from edges union all select film_id, j, i, w, w0, false from edges
), {name} as (
select film_id, cast(min(shot_no) as int) as lo, cast(max(shot_no) as int) as hi, 0 as depth, null::int as plo, null::int as phi, null::int as pk, null::double as pscore from shots group by film_id
union all
select film_id, cast(unnest([lo, b.k + 1]) as int), cast(unnest([b.k, hi]) as int), depth + 1, lo, hi, b.k, b.s from (
    select film_id, lo, hi, depth, min({{'s': {score('')}, 'k': shot_no, 'n': {score('0')}}}) as b from (
        select *, {sums} from (
            select p.film_id, p.lo, p.hi, p.depth, t.shot_no, {ends}
            from {name} p join shots t on t.film_id = p.film_id and t.shot_no between p.lo and p.hi
            left join {name}_ways e on e.film_id = p.film_id and e.shot_no = t.shot_no and e.other between p.lo and p.hi where p.lo < p.hi group by all)
        window w as (partition by film_id, lo, hi order by shot_no rows unbounded preceding))
    where shot_no < hi and shot_no - lo + 1 >= {min_shots} and hi - shot_no >= {min_shots} group by all)
where {limit}
), {name}_seg as (
select t.film_id, t.lo, t.hi, t.depth, c.pscore as ncut, c.pk as cut_at from {name} t left join (select distinct film_id, plo, phi, pk, pscore from {name}) c on c.film_id = t.film_id and c.plo = t.lo and c.phi = t.hi)"""


def best_first(count: int, min_shots: int = 1) -> str:
    """tree_seg for best-first splitting into count scenes: the tree of all splits, of which a walk takes the least open one at a time."""
    return (
        tree("true", min_shots, name="every")
        + f""", open_split as (select film_id, {{'s': ncut, 'lo': lo, 'hi': hi, 'k': cut_at}} as x, lo, hi, depth from every_seg where cut_at is not null
), walked as (
select film_id, 1 as n, [x] as open, null::struct(s double, lo int, hi int, k int) as pick from open_split where depth = 0
union all
select w.film_id, n + 1, [y for y in ([z for z in open if z <> least_open] || [l.x, r.x]) if y is not null], least_open
from (select *, list_min(open) as least_open from walked where n < {count} and len(open) > 0) w
left join open_split l on l.film_id = w.film_id and l.lo = least_open.lo and l.hi = least_open.k left join open_split r on r.film_id = w.film_id and r.lo = least_open.k + 1 and r.hi = least_open.hi
), tree_seg as (
select e.film_id, e.lo, e.hi, e.depth, case when p.film_id is not null then e.ncut end as ncut, case when p.film_id is not null then e.cut_at end as cut_at
from every e0 join every_seg e on e.film_id = e0.film_id and e.lo = e0.lo and e.hi = e0.hi
left join walked p on p.film_id = e.film_id and p.pick.lo = e.lo and p.pick.hi = e.hi
left join walked q on q.film_id = e.film_id and q.pick.lo = e0.plo and q.pick.hi = e0.phi
where e0.plo is null or q.film_id is not null)"""
    )


def absorbed(least: int) -> str:
    """marked, of marked0, with shots of under `least` frames part of the next one, the last of the one before."""
    return f"""len as (select film_id, shot_no, count(*) as n, row_number() over (partition by film_id order by shot_no) as r, count(*) over (partition by film_id) as shots from marked0 group by film_id, shot_no
), fold as (
select film_id, r, shot_no, n, shots, 0 as cur, n as acc from len where r = 1
union all
select l.film_id, l.r, l.shot_no, l.n, l.shots, case when f.acc >= {least} then f.cur + 1 else f.cur end, case when f.acc >= {least} then l.n else f.acc + l.n end
from fold f join len l on l.film_id = f.film_id and l.r = f.r + 1
), tail as (select film_id, cur as lc, acc as la from fold where r = shots
), final as (select f.film_id, f.shot_no as was, cast(case when la < {least} and cur = lc and cur > 0 then cur - 1 else cur end as int) as now from fold f join tail using (film_id)
), marked as (select m.* replace (now as shot_no) from marked0 m join final on final.film_id = m.film_id and was = shot_no)"""


def greedy(threshold: float) -> str:
    """picked(film_id, shot_no, chosen): the middle frame of a shot, then in order each that overlaps with all chosen ones by less than threshold."""
    return f"""ord as (
select film_id, shot_no, frame_no, hist, n_px, row_number() over v as r, count(*) over (partition by film_id, shot_no) as n,
    (min(frame_no) over (partition by film_id, shot_no) + max(frame_no) over (partition by film_id, shot_no)) // 2 as m from marked window v as (partition by film_id, shot_no order by frame_no)
), pick as (
select film_id, shot_no, 0 as r, n, [{{'f': frame_no, 'h': hist, 'p': n_px}}] as chosen from ord where frame_no = m
union all
select o.film_id, o.shot_no, o.r, o.n, case when o.frame_no <> o.m and list_max([{overlap('c.h', 'c.p', 'o.hist', 'o.n_px')} for c in chosen]) < {threshold} - 1e-12 then chosen || [{{'f': o.frame_no, 'h': o.hist, 'p': o.n_px}}] else chosen end
from pick p join ord o on o.film_id = p.film_id and o.shot_no = p.shot_no and o.r = p.r + 1
), picked as (select film_id, shot_no, chosen from pick where r = n)"""


def set_edges(d: float = 20.0) -> str:
    """edges with the best overlap of all pairs of picked key frames."""
    base = edges("gauss", d).replace("pairs as (", "middles as (", 1).replace("from pairs)", "from pairs)", 1)
    head, rest = base.split("), report as", 1)
    return f"""{head}), sets as (
select x.film_id, x.shot_no as i, y.shot_no as j, max({overlap('c.h', 'c.p', 'e.h', 'e.p')}) as best
from (select film_id, shot_no, unnest(chosen) as c from picked) x join (select film_id, shot_no, unnest(chosen) as e from picked) y on x.film_id = y.film_id and x.shot_no < y.shot_no group by all
), pairs as (select m.* replace (best as colour) from middles m join sets using (film_id, i, j)), report as{rest}"""


#: Scenes of the leaves, shots with their scene, and where scenes start.
LEAVES = """scenes as (select film_id, cast(row_number() over (partition by film_id order by lo) as int) as scene_no, lo as first_shot, hi as last_shot from tree_seg where cut_at is null
), scenes_n as (select s.*, c.scene_no from shots s join scenes c on c.film_id = s.film_id and s.shot_no between c.first_shot and c.last_shot
), found as (select c.film_id, s.a as start_frame from scenes c join shots s on s.film_id = c.film_id and s.shot_no = c.first_shot)"""

RATIOS = "case when correct > 0 then round(correct / true_n, 6) else 0 end as recall, case when correct > 0 then round(correct / found_n, 6) else 0 end as precision, case when correct > 0 then round(2 * correct / (true_n + found_n), 6) end as f1"


def pooled(reel: str, graph: str, cut: str, tolerance: float, labels: dict[str, str], first: bool = True, more: str = "") -> str:
    """One row: labels, counts and ratios over all films of a reel."""
    starts = "" if first else ", truth as (select * from every_truth where start_frame > 0), found as (select * from every_found where start_frame > 0)"
    truth, leaves = (TRUTH, LEAVES) if first else (TRUTH.replace("truth as", "every_truth as", 1), LEAVES.replace("found as", "every_found as", 1))
    chain = query(reel, SIM, GIVEN, SHOTS, graph, cut, leaves, truth + starts, matches(tolerance), recursive=True, select=f"""select {', '.join(f'{v} as {k}' for k, v in labels.items())}, true_n, found_n, correct, {RATIOS}{more}
from (select (select count(*) from truth) as true_n, (select count(*) from found) as found_n, (select count(*) from matched) as correct)""")
    return f"select * from ({chain})"


def query(*parts: str, select: str, recursive: bool = False) -> str:
    return f"with {'recursive ' * recursive}" + reduce(lambda a, b: f"{a},\n{b}", parts) + f"\n{select}"
