"""The same results in SQL: sequences, queries, brute-force distances and whole-number Haar features."""

from __future__ import annotations

from undertow.functions.features import FeatureSpec

LORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_suppkey, l_extendedprice"
_PERIODIC = "40 * (((pos % 1000) * 37) % 101) + 10 * abs((pos % 1000) - 500) + cast(round(value) as bigint)"
SEQUENCES = {
    "balance": "select 'balance' as sid, row_number() over o as pos, cast(sum(cast(round((o_totalprice - 250750) / 1000) as bigint)) over o as bigint) as iv from orders window o as (order by o_orderdate, o_orderkey rows unbounded preceding)",
    "walk": f"select 'walk' as sid, row_number() over o as pos, cast(sum(cast(round((l_extendedprice - 52950) / 1000) as bigint)) over o as bigint) as iv from lineitem window o as (order by {LORDER} rows unbounded preceding)",
    "periodic": f"select 'periodic' as sid, pos, cast({_PERIODIC} as bigint) as iv from (select row_number() over (order by ts, event_id) as pos, value from events)",
    "noise": "select 'noise' as sid, row_number() over (order by ts, event_id) as pos, cast(round(value * 100) as bigint) as iv from events",
    "supplier": f"select cast(l_suppkey as varchar) as sid, row_number() over (partition by l_suppkey order by {LORDER}) as pos, cast(round(l_extendedprice) as bigint) as iv from lineitem",
    "user": "select cast(user_id as varchar) as sid, row_number() over (partition by user_id order by ts, event_id) as pos, cast(round(value * 100) as bigint) as iv from events",
    "type": "select event_type as sid, row_number() over (partition by event_type order by ts, event_id) as pos, cast(round(value * 100) as bigint) as iv from events",
    "words": r"select cast(doc_id as varchar) as sid, i as pos, length(t[i]) as iv from (select doc_id, string_split_regex(text, '\s+') as t from documents), unnest(range(1, len(t) + 1)) as u(i)",
}

SEQUENCES["moving"] = f"select sid, pos, cast(sum(iv) over (order by pos rows between 7 preceding and current row) as bigint) as iv from ({SEQUENCES['balance']})"
SEQUENCES["shifted"] = f"select sid, pos, 3 * iv - 7 as iv from ({SEQUENCES['balance']})"
SEQUENCES["normalised"] = f"select sid, pos, cast(round(1000 * (iv - avg(iv) over p) / stddev_pop(iv) over p) as bigint) as iv from ({SEQUENCES['supplier']}) window p as (partition by sid)"


def queried(seq: str, length: int, js: tuple[int | str, ...]) -> str:
    """``e`` (entries), ``n`` (lengths), ``o`` (the drawn queries' places) and ``q`` (their entries). A name in ``js`` is a
    number with what follows an @."""
    picks = ", ".join(f"('{j}', {str(j).split('@')[0]})" for j in js)
    return f"""e as materialized ({SEQUENCES[seq]}),
n as (select sid, count(*) as n from e group by sid),
longest as (select sid, n - {length} + 1 as m from n order by n desc, sid limit 1),
o as (select '{length}-' || name as qid, sid as qsid, 1 + (j * (m // 10) + 31 * {length}) % m as start from longest, (values {picks}) as t(name, j)),
q as (select qid, pos - start + 1 as k, iv from o join e on sid = qsid and pos >= start and pos < start + {length}),
qv as (select qid, list(cast(iv as double) order by k) as qv from q group by qid)"""


def distances(length: int) -> str:
    """``d``: exact squared distances of all slices to all queries; whole numbers below 2^53, so doubles are exact."""
    return f"""s as materialized (select sid, pos as off, list(cast(iv as double)) over (partition by sid order by pos rows between current row and {length - 1} following) as v from e),
d as materialized (select qid, sid, off, cast(list_dot_product(v, v) - 2 * list_dot_product(v, qv) + list_dot_product(qv, qv) as bigint) as d2 from s, qv where len(v) = {length})"""


def tolerance(share: float | str) -> str:
    """``t``: each query's squared tolerance, the k-th smallest distance for that share of all slices."""
    return f"""r as (select *, row_number() over (partition by qid order by d2, sid, off) as rank, count(*) over (partition by qid) as slices from d),
t as (select qid, d2 as eps2 from r where rank = greatest(1, cast(floor({share} * slices + 0.5) as bigint)))"""


def brute(seq: str, length: int, js: tuple[int, ...], share: float | str | None, select: str = "select qid, sid, off, d2 from d join t using (qid) where d2 <= eps2") -> str:
    """Matches by brute force; ``share`` None is the tolerance 0."""
    t = "t as (select qid, 0 as eps2 from qv)" if share is None else tolerance(share)
    return f"with {queried(seq, length, js)},\n{distances(length)},\n{t}\n{select}"


def _signed(spec: FeatureSpec, part) -> list[str]:
    w, out, width = spec.w, [], spec.w
    out.append(part(0, w))
    while len(out) < spec.f:
        for s in range(0, w, width):
            out.append(f"({part(s, s + width // 2)}) - ({part(s + width // 2, s + width)})")
        width //= 2
    return out[: spec.f]


def disjoint(spec: FeatureSpec, source: str = "e", name: str = "p") -> str:
    """``p (sid, dw_off, f0...)``: whole-number Haar features of disjoint windows."""
    w = spec.w
    part = lambda a, b: f"sum(case when (pos - 1) % {w} >= {a} and (pos - 1) % {w} < {b} then iv else 0 end)"
    cols = ", ".join(f"cast({x} as bigint) as f{i}" for i, x in enumerate(_signed(spec, part)))
    return f"{name} as (select sid, cast(((pos - 1) // {w}) * {w} + 1 as bigint) as dw_off, {cols} from {source} group by sid, (pos - 1) // {w} having count(*) = {w})"


def sliding(spec: FeatureSpec, source: str, name: str, key: str = "sid", pos: str = "pos", at: str = "off") -> str:
    """The same of the window at every position, from prefix sums."""
    w = spec.w
    prefix = lambda k: "c - iv" if k == 0 else "c" if k == 1 else f"lead(c, {k - 1}) over o"
    part = lambda a, b: f"({prefix(b)}) - ({prefix(a)})"
    cols = ", ".join(f"cast({x} as bigint) as f{i}" for i, x in enumerate(_signed(spec, part)))
    return f"""{name} as (select * exclude (whole) from (select {key}, {pos} as {at}, lead(c, {w - 1}) over o is not null as whole, {cols}
  from (select *, sum(iv) over (partition by {key} order by {pos} rows unbounded preceding) as c from {source})
  window o as (partition by {key} order by {pos})) where whole)"""


def near(spec: FeatureSpec, a: str, b: str) -> str:
    return " + ".join(f"{w} * ({a}.f{i} - {b}.f{i}) * ({a}.f{i} - {b}.f{i})" for i, w in enumerate(spec.weights()))


def ddm_candidates(seq: str, length: int, js: tuple[int, ...], share: float | str | None, spec: FeatureSpec) -> str:
    """CTEs up to ``c (qid, sid, off, i, at)``: candidates of the disjoint-data matcher."""
    p = (length + 1) // spec.w - 1
    return f"""{brute(seq, length, js, share, '').rstrip()},
{disjoint(spec)},
{sliding(spec, 'q', 'x', 'qid', 'k', 'i')},
c as (select x.qid, p.sid, p.dw_off - x.i + 1 as off, x.i, p.dw_off as at from p, x join t on t.qid = x.qid, n
  where {p} * ({near(spec, 'p', 'x')}) <= t.eps2 * {spec.scale} and n.sid = p.sid and p.dw_off - x.i + 1 >= 1 and p.dw_off - x.i + {length} <= n.n)"""


def sdm_pieces(length: int, spec: FeatureSpec) -> str:
    """``y (qid, i, shift, f*)``: the query's disjoint windows."""
    return f"""{disjoint(spec, "(select qid as sid, k as pos, iv from q)", "y0")},
y as (select sid as qid, (dw_off - 1) // {spec.w} + 1 as i, dw_off - 1 as shift, * exclude (sid, dw_off) from y0)"""


def boxes(spec: FeatureSpec, m: int) -> str:
    """``b (sid, start_off, end_off, lo*, hi*)``: boxes of ``m`` sliding windows each."""
    cols = ", ".join([*[f"min(f{i}) as lo{i}" for i in range(spec.f)], *[f"max(f{i}) as hi{i}" for i in range(spec.f)]])
    return f"{sliding(spec, 'e', 'z')},\nb as (select sid, min(off) as start_off, max(off) as end_off, {cols} from z group by sid, (off - 1) // {m})"


def sdm_candidates(seq: str, length: int, js: tuple[int, ...], share: float | str | None, spec: FeatureSpec, m: int | None) -> str:
    """CTEs up to ``c``: candidates of the sliding-data matcher with boxes of ``m`` windows, or with points."""
    p = length // spec.w
    head = f"{brute(seq, length, js, share, '').rstrip()},\n{sdm_pieces(length, spec)}"
    legal = f"n.sid = h.sid and h.at - h.shift >= 1 and h.at - h.shift + {length} - 1 <= n.n"
    if m is None:
        return f"""{head},
{sliding(spec, 'e', 'z')},
h as (select y.qid, y.i, y.shift, z.sid, z.off as at from z, y join t on t.qid = y.qid where {p} * ({near(spec, 'z', 'y')}) <= t.eps2 * {spec.scale}),
c as (select h.qid, h.sid, h.at - h.shift as off, h.i, h.at from h, n where {legal})"""
    gap = " + ".join(f"{w} * power(greatest(lo{i} - y.f{i}, y.f{i} - hi{i}, 0), 2)" for i, w in enumerate(spec.weights()))
    return f"""{head},
{boxes(spec, m)},
g as (select y.qid, y.i, y.shift, b.sid, b.start_off, b.end_off from b, y join t on t.qid = y.qid where {p} * ({gap}) <= t.eps2 * {spec.scale}),
h as (select qid, i, shift, sid, unnest(range(start_off, end_off + 1)) as at from g),
c as (select h.qid, h.sid, h.at - h.shift as off, h.i, h.at from h, n where {legal})"""


def grid(seq: str, length: int, js: tuple[int, ...], shares: tuple[float, ...], ddm: FeatureSpec, sdm: FeatureSpec, m: int) -> str:
    """CTEs with ``cd`` and ``c``, candidates of both matchers, for every query at every share: ``length-j@share``."""
    names = tuple(f"{j}@{s:g}" for s in shares for j in js)
    share = "cast(split_part(qid, '@', 2) as double)"
    head = brute(seq, length, names, share, "").rstrip()
    first = ddm_candidates(seq, length, names, share, ddm).replace("\nc as (", "\ncd as (")
    return first + sdm_candidates(seq, length, names, share, sdm, m)[len(head) :]
