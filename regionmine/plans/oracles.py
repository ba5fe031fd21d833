"""The queries in SQL for a single-node engine, from the definitions: all pairs, all rectangles,
recursion over columns. Written apart from the solvers, as a check on them."""

from __future__ import annotations

from .queries import ATTRS, OBJECTIVES, REGION, TRIANGLE


def bucketed(source: str, attrs: dict, n: int, extra: str) -> str:
    """CTE ``b``: tie-safe equal-frequency buckets of each attribute (name: expression), numbered
    without gaps, and the extra columns."""
    ranks = ", ".join(f"(rank() over (order by {e}) - 1) * {n} // count(*) over () as k_{a}" for a, e in attrs.items())
    dense = ", ".join(f"dense_rank() over (order by k_{a}) - 1 as {a}" for a in attrs)
    return f"b0 as (select {ranks}, {extra} from {source}), b as (select *, {dense} from b0)"


def cells(source: str, a: str, b: str, n: int, condition: str) -> str:
    """CTE ``g``: bx, by_, n, h; and ``d``: the same with empty cells."""
    return (
        bucketed(source, {"bx": a, "by_": b}, n, f"({condition}) as c")
        + ", g as (select bx, by_, count(*) as n, count(*) filter (where c) as h from b group by 1, 2)"
        + f", d as (select x.i as bx, y.i as by_, coalesce(g.n, 0) as n, coalesce(g.h, 0) as h from range({n}) x(i), range({n}) y(i) left join g on g.bx = x.i and g.by_ = y.i)"
    )


QTY = cells("lineitem", "l_quantity", "l_extendedprice", 8, TRIANGLE)
TINY = cells("customer", "c_acctbal", "c_nationkey", 4, "c_mktsegment = 'BUILDING'")
BALANCE = bucketed("customer", {"bx": "c_acctbal"}, 50, "(c_mktsegment = 'BUILDING') as c") + ", g as (select bx, count(*) as n, count(*) filter (where c) as h from b group by 1)"

#: Sums of each column's intervals, empty cells included.
SPANS = ", v as (select x.bx, x.by_ as lo, y.by_ as hi, sum(z.n) as n, sum(z.h) as h from d x join d y on x.bx = y.bx and x.by_ <= y.by_ join d z on z.bx = x.bx and z.by_ between x.by_ and y.by_ group by 1, 2, 3)"


def runs(weight: str) -> str:
    return f", r as (select x.bx as lo, y.bx as hi, sum(z.n) as n, sum(z.h) as h from g x join g y on x.bx <= y.bx join g z on z.bx between x.bx and y.bx group by 1, 2), s as (select *, {weight} as gain from r)"


def rectangles() -> str:
    return SPANS + ", r as (select x.bx as c1, y.bx as c2, x.lo, x.hi, sum(z.n) as n, sum(z.h) as h from v x join v y on x.lo = y.lo and x.hi = y.hi and x.bx <= y.bx join v z on z.lo = x.lo and z.hi = x.hi and z.bx between x.bx and y.bx group by 1, 2, 3, 4)"


def xmono_gain(grid: str, size: int, weight: str) -> str:
    """Largest gain by recursion over columns; the state is the last interval."""
    return f"""with recursive {grid}{SPANS}, w as (select bx, lo, hi, cast({weight} as bigint) as g from v),
    f as (select bx, lo, hi, g as val from w where bx = 0
      union all
      select w.bx, w.lo, w.hi, w.g + greatest(0, max(f.val)) from f join w on w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi where w.bx < {size} group by w.bx, w.lo, w.hi, w.g),
    m as (select max(val) as x from f)"""


def frontier(grid: str, size: int, pick: str = "max") -> str:
    """CTE ``p``: for each support k the most (or fewest) hits of an x-monotone region."""
    return f"""with recursive {grid}{SPANS},
    f as (select bx, lo, hi, cast(n as bigint) as k, cast(h as bigint) as t, true as fresh from v where bx = 0
      union all
      select bx, lo, hi, k, {pick}(t), true from (
        select w.bx, w.lo, w.hi, cast(f.k + w.n as bigint) as k, cast(f.t + w.h as bigint) as t from f join v w on w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi
        union all
        select w.bx, w.lo, w.hi, cast(w.n as bigint), cast(w.h as bigint) from (select distinct bx from f) q join v w on w.bx = q.bx + 1
      ) where bx < {size} group by bx, lo, hi, k),
    p as (select k, {pick}(t) as t from f where k > 0 group by k)"""


def walked(name: str, spans: str, weight: str, size: int) -> str:
    """CTEs: ``name`` has the region of largest weight by recursion over columns, as text."""
    one = "w.bx || ':' || w.lo || '-' || w.hi"
    return f""", {name}_w as (select bx, lo, hi, cast({weight} as hugeint) as g from {spans}),
    {name}_f as (select w.bx, w.lo, w.hi, w.g as val, {one} as path from {name}_w w where w.bx = 0
      union all
      select w.bx, w.lo, w.hi, w.g + greatest(0, max(f.val)), case when max(f.val) > 0 then arg_max(f.path, f.val) || ' ' else '' end || {one}
      from {name}_f f join {name}_w w on w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi where w.bx < {size} group by w.bx, w.lo, w.hi, w.g),
    {name} as (select path, val from {name}_f order by val desc limit 1)"""


def parts(name: str) -> str:
    """The column intervals of a region that ``walked`` found."""
    return f"(select split_part(i, ':', 1)::int as bx, split_part(split_part(i, ':', 2), '-', 1)::int as lo, split_part(i, '-', 2)::int as hi from {name}, unnest(string_split(path, ' ')) u(i))"


def xmono_region(grid: str, size: int, sign: str = "2 * h - n") -> str:
    """Region of largest gain with its support and hits; of equal gains the larger support."""
    return f"with recursive {grid}{SPANS}, tt as (select sum(n) as t from d)" + walked("best", "v, tt", f"({sign}) * (t + 1) + n", size) + (
        f" select (select path from best) as region, sum(v.n) as n, sum(v.h) as h, 2 * sum(v.h) - sum(v.n) as gain from {parts('best')} r join v on v.bx = r.bx and v.lo = r.lo and v.hi = r.hi"
    )


def swept(grid: str, size: int, steps: int, cls: str = "xmono", sides: tuple = (1,), value: str = "h", low: str = "0", high: str = "1") -> str:
    """CTE ``stamps``: p, n, h of the region of largest gain for ``steps`` + 1 slopes from low to high;
    side -1 asks for the fewest hits instead."""
    out = f"with recursive {grid}{SPANS.replace('sum(z.h) as h', f'sum(z.{value}) as h')}, tt as (select sum(n) as t from d)"
    found = []
    for k, side in enumerate(sides):
        gain = f"{side} * ({steps} * h - ({low} * {steps} + p * ({high} - {low})) * n)"
        out += f", w{k} as (select p, bx, lo, hi, n, h, cast({gain} as hugeint) * (t + 1) + n as g from v, tt, range({steps + 1}) r(p))"
        if cls == "xmono":
            out += f""", f{k} as (select p, bx, lo, hi, struct_pack(val := g, n := n, h := h) as s from w{k} where bx = 0
              union all
              select w.p, w.bx, w.lo, w.hi, case when max(f.s.val) > 0 then struct_pack(val := w.g + max(f.s.val), n := w.n + arg_max(f.s.n, f.s.val), h := w.h + arg_max(f.s.h, f.s.val)) else struct_pack(val := w.g, n := w.n, h := w.h) end
              from f{k} f join w{k} w on w.p = f.p and w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi where w.bx < {size} group by w.p, w.bx, w.lo, w.hi, w.g, w.n, w.h)"""
        else:
            out += f""", f{k} as (select p, bx, lo, hi, true as up, true as down, struct_pack(val := g, n := n, h := h) as s from w{k} where bx = 0
              union all
              select p, bx, lo, hi, up, down, arg_max(s, s.val) from (
                select w.p, w.bx, w.lo, w.hi, f.up and w.hi >= f.hi as up, f.down and w.lo <= f.lo as down, struct_pack(val := w.g + f.s.val, n := w.n + f.s.n, h := w.h + f.s.h) as s
                from f{k} f join w{k} w on w.p = f.p and w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi where (w.hi <= f.hi or f.up) and (w.lo >= f.lo or f.down)
                union all
                select w.p, w.bx, w.lo, w.hi, true, true, struct_pack(val := w.g, n := w.n, h := w.h) from (select distinct bx from f{k}) q join w{k} w on w.bx = q.bx + 1
              ) where bx < {size} group by p, bx, lo, hi, up, down)"""
        found.append(f"select p, {k} as side, arg_max(s, s.val) as s from f{k} group by p")
    return out + f", stamps as (select p, side, s.n as n, s.h as h from ({' union all '.join(found)}))"


#: Corners: stamps under no chord and on none, between the ends of slope 1 and slope 0.
CORNERS = """, e1 as (select k, t from p order by t - k desc, k desc limit 1), e0 as (select k, t from p order by t desc, k desc limit 1),
    q as (select p.k, p.t from p, e0, e1 where p.k between e1.k and e0.k),
    corner as (select c.k, c.t from q c where not exists (select 1 from q a join q z on a.k < c.k and z.k > c.k where (a.t - c.t) * (z.k - c.k) + (z.t - c.t) * (c.k - a.k) >= 0))"""


def impurity(kind: str, p: str) -> str:
    if kind == "gini":
        return f"2 * ({p}) * (1 - ({p}))"
    if kind == "variance":
        return f"({p}) * (1 - ({p}))"
    return f"(case when ({p}) > 0 and ({p}) < 1 then -({p}) * log2({p}) - (1 - ({p})) * log2(1 - ({p})) else 0 end)"


def mean_impurity(kind: str, n: str, h: str, rows: str, hits: str) -> str:
    a, b = (f"coalesce({x} * {impurity(kind, f'(1.0 * ({y})) / nullif({x}, 0)')}, 0)" for x, y in ((n, h), (f"({rows} - {n})", f"{hits} - {h}")))
    return f"(({a}) + ({b})) / {rows}"


def split(kind: str) -> str:
    up, down = frontier(TINY, 4), frontier(TINY, 4, "min")
    value = mean_impurity(kind, "s.k", "s.t", "u.n", "u.h")
    total = "(select sum(n) as n, sum(h) as h from d) u"
    return f"select round(min(x), 9) as impurity from (select min(x) as x from ({up} select {value} as x from p s, {total}) union all select min(x) from ({down} select {value} as x from p s, {total}))"


def purest_split(grid: str, size: int, kind: str, cls: str, steps: int = 400) -> str:
    """The stamps of both hulls and the least impurity among them (CTE ``best``: x, n, h, rows, hits)."""
    value = mean_impurity(kind, "s.n", "s.h", "u.n", "u.h")
    return swept(grid, size, steps, cls, (1, -1)) + f", best as (select {value} as x, s.n, s.h, u.n as rows, u.h as hits from stamps s, (select sum(n) as n, sum(h) as h from d) u where s.n < u.n order by round(x, 12) limit 1)"


def tree_root(attrs: list[str], cls: str) -> str:
    """A tree of one split: the purest over all pairs of attributes."""
    pairs = [(a, b) for i, a in enumerate(attrs) for b in attrs[i + 1 :]]
    tried = " union all ".join(f"select * from ({purest_split(cells('lineitem', a, b, 8, TRIANGLE), 8, 'entropy', cls)} select * from best)" for a, b in pairs)
    return f"with one as (select * from ({tried}) order by round(x, 12) limit 1) select 0 as depth, rows as n, hits as h, false as leaf from one union all select 1, n, h, true from one union all select 1, rows - n, hits - h, true from one"


def small_tree(attrs: list[str], cut: bool) -> str:
    """A tree of two levels whose splits are runs of one attribute's buckets, or cuts, by trying all."""
    out = bucketed("lineitem", {a: a for a in attrs}, 8, f"({TRIANGLE}) as c") + ", n1 as (select * from b)"

    def picked(k: int) -> str:
        long = " union all ".join(f"select '{a}' as attr, {a} as x, c from n{k}" for a in attrs)
        start = "x.x = (select min(x) from l{k} where attr = x.attr)".format(k=k) if cut else "true"
        before = impurity("entropy", "th * 1.0 / tn")
        return f""", l{k} as ({long}), g{k} as (select attr, x, count(*) as n, count(*) filter (where c) as h from l{k} group by 1, 2),
        t{k} as (select count(*) as tn, count(*) filter (where c) as th from n{k}),
        r{k} as (select x.attr, x.x as lo, y.x as hi, sum(z.n) as n, sum(z.h) as h from g{k} x join g{k} y on x.attr = y.attr and x.x <= y.x join g{k} z on z.attr = x.attr and z.x between x.x and y.x where {start} group by 1, 2, 3),
        s{k} as (select * from (select r.*, tn, th, {mean_impurity('entropy', 'n', 'h', 'tn', 'th')} as m from r{k} r, t{k} where n < tn order by round(m, 12), attr, hi limit 1) where tn >= 50 and greatest(th * 1.0 / tn, 1 - th * 1.0 / tn) < 0.9 and {before} - m > 1e-9)"""

    inside = "case s1.attr " + " ".join(f"when '{a}' then {a}" for a in attrs) + " end between s1.lo and s1.hi"
    out += picked(1) + f", n2 as (select b.* from b, s1 where {inside}), n3 as (select b.* from b, s1 where not ({inside}))" + picked(2) + picked(3)
    rows = ["select 0 as depth, tn as n, th as h, not exists (select 1 from s1) as leaf from t1"]
    for k in (2, 3):
        rows += [f"select 1, tn, th, not exists (select 1 from s{k}) from t{k} where tn > 0", f"select 2, n, h, true from s{k}", f"select 2, tn - n, th - h, true from s{k}"]
    return f"with {out} " + " union all ".join(rows)


def small_regression_tree() -> str:
    """The same for a numeric target: runs of parts' keys or sizes that leave the least variance."""
    attrs = ("p_partkey", "p_size")
    out = bucketed("part", {a: a for a in attrs}, 10, "round(p_retailprice * 10) as y") + ", n1 as (select * from b)"

    def picked(k: int) -> str:
        long = " union all ".join(f"select '{a}' as attr, {a} as x, y from n{k}" for a in attrs)
        return f""", l{k} as ({long}), g{k} as (select attr, x, count(*) as n, sum(y) as h from l{k} group by 1, 2),
        t{k} as (select count(*) as tn, sum(y) as th, sum(y * y) as tq from n{k}),
        r{k} as (select x.attr, x.x as lo, y.x as hi, sum(z.n) as n, sum(z.h) as h from g{k} x join g{k} y on x.attr = y.attr and x.x <= y.x join g{k} z on z.attr = x.attr and z.x between x.x and y.x group by 1, 2, 3),
        s{k} as (select * from (select r.*, tn, th, tq, (tq - h * h / n - (th - h) * (th - h) / (tn - n)) / tn as m from r{k} r, t{k} where n < tn order by round(m, 9), attr, hi limit 1) where tn >= 50 and tq / tn - (th / tn) * (th / tn) > 1e-12 and tq / tn - (th / tn) * (th / tn) - m > 1e-9)"""

    inside = "case s1.attr " + " ".join(f"when '{a}' then {a}" for a in attrs) + " end between s1.lo and s1.hi"
    out += picked(1) + f", n2 as (select b.* from b, s1 where {inside}), n3 as (select b.* from b, s1 where not ({inside}))" + picked(2) + picked(3)
    rows = ["select 0 as depth, tn as n, round(th / tn, 6) as mean, not exists (select 1 from s1) as leaf from t1"]
    for k in (2, 3):
        rows += [f"select 1, tn, round(th / tn, 6), not exists (select 1 from s{k}) from t{k} where tn > 0", f"select 2, n, round(h / n, 6), true from s{k}", f"select 2, tn - n, round((th - h) / (tn - n), 6), true from s{k}"]
    return f"with {out} " + " union all ".join(rows)


def row(workload: str, task: str, param: str | None, objective: str, cls: str, gain: str, source: str, calls: str = "1") -> str:
    """A row of a workload from n and h of a source; task and gain are expressions."""
    literal = "null" if param is None else f"'{param}'"
    return f"select '{workload}' as workload, {task} as task, {literal} as param, '{objective}' as objective, '{cls}' as cls, n, cast(h as double) as h, h * 1.0 / nullif(n, 0) as conf, cast({gain} as double) as gain, cast(null as double) as seconds, {calls} as calls from ({source})"


def w2() -> str:
    grid, task = cells("lineitem", "l_quantity", "l_extendedprice", 20, TRIANGLE), "'l_quantity,l_extendedprice=>gold'"
    found = {"rect": f"with {grid}{rectangles()} select n, h from r order by 2 * h - n desc, n desc limit 1", "xmono": xmono_region(grid, 20), "orthoconvex": orthoconvex_region(grid, 20)}
    return " union all ".join(row("w2", task, "1/2", "max_gain", cls, "2 * h - n", source) for cls, source in found.items())


def w3() -> str:
    line, task = f"with {BALANCE}{runs('0')}", "'c_acctbal=>building'"
    widest = lambda p, q: f"select coalesce(max(n), 0) as n, coalesce(arg_max(h, n), 0) as h from ({line} select n, h from r where {q} * h >= {p} * n)"
    return " union all ".join((
        row("w3", task, "1/5", "max_gain", "range", "5 * h - n", line + " select n, h from r order by 5 * h - n desc, n desc limit 1"),
        row("w3", task, "11/50", "widest", "range", "50 * h - 11 * n", widest(11, 50)),
        row("w3", task, "2/5", "widest", "range", "5 * h - 2 * n", widest(2, 5)),
        row("w3", task, "200", "purest", "range", "null", f"select coalesce(n, 0) as n, coalesce(h, 0) as h from (select 1) left join ({line} select n, h from r where n >= 200 order by h * 1.0 / n desc, n desc limit 1) on true"),
    ))


def w14() -> str:
    sets = """with x as (select l_orderkey as o, p_type as t from lineitem join part on l_partkey = p_partkey union select l_orderkey, p_brand from lineitem join part on l_partkey = p_partkey),
    m as (select greatest(1, count(*) // 50) as least from orders), one as (select t, count(*) as n from x group by 1 having n >= (select least from m)), i as (select x.* from x join one using (t)),
    two as (select a.t as a, b.t as b, count(*) as n from i a join i b on a.o = b.o and a.t < b.t group by 1, 2 having n >= (select least from m)),
    three as (select a.t as a, b.t as b, c.t as c, count(*) as n from i a join i b on a.o = b.o and a.t < b.t join i c on b.o = c.o and b.t < c.t group by 1, 2, 3 having count(*) >= (select least from m)),
    r as (select a as lhs, b as target, one.n, two.n as h from two join one on t = a union all select b, a, one.n, two.n from two join one on t = b
      union all select three.a || '&' || three.b, c, two.n, three.n from three join two on two.a = three.a and two.b = three.b
      union all select three.a || '&' || c, three.b, two.n, three.n from three join two on two.a = three.a and two.b = c
      union all select three.b || '&' || c, three.a, two.n, three.n from three join two on two.a = three.b and two.b = c)"""
    return row("w14", "lhs || '=>' || target", "0.4", "boolean", "rule", "null", sets + " select * from r where h / n >= 0.4", "null")


def w16() -> str:
    docs = "(select n_chars, len(regexp_extract_all(text, '[^ \\t\\n\\r]+')) as n_words, toxic, quality from documents join labels using (doc_id))".replace("\\\\", "\\")
    pages = "(select length(html) as html_length, (length(html) - length(replace(html, '<a ', ''))) // 3 as links, contains(url, '/en/') as en from pages)"
    words = "(select len(regexp_extract_all(text, '[^ \\t\\n\\r]+')) as n_words, length(text) > 200 as long from benchmark)".replace("\\\\", "\\")
    made = [
        (docs, "n_chars", "n_words", "n_chars,n_words=>toxic", "toxic = 1", 6), (docs, "n_chars", "n_words", "n_chars,n_words=>quality", "quality = 1", 6),
        ("conversations", "turn", "length(text)", "turn,n_length=>user", "role = 'user'", 8), (pages, "html_length", "links", "html_length,links=>en", "en", 5),
        ("events", "hour(ts)", "value", "hour,value=>purchase", "event_type = 'purchase'", 8),
    ]
    rows = [row("w16", f"'{task}'", "1/2", "max_gain", "xmono", "2 * h - n", xmono_region(cells(source, a, b, n, c), n)) for source, a, b, task, c, n in made]
    lengths = f"with {bucketed(words, {'bx': 'n_words'}, 6, 'long')} select bx, count(*) as n, count(*) filter (where long) as h from b group by 1"
    return " union all ".join([*rows, row("w16", "'n_words=>long#' || bx", None, "histogram", "range", "null", lengths, "0")])


def secondary(mode: str) -> str:
    """Three regions, each found without the cells of those before."""
    from .queries import TWO

    out = f"with recursive {cells('lineitem', 'l_quantity', 'l_extendedprice', 8, TWO)}, tt as (select sum(n) as t from d), d0 as (select *, false as gone from d)"
    rows = []
    for k in range(3):
        out += f", v{k} as (select x.bx, x.by_ as lo, y.by_ as hi, sum(z.n) as n, sum(z.h) as h, bool_or(z.gone) as gone from d{k} x join d{k} y on x.bx = y.bx and x.by_ <= y.by_ join d{k} z on z.bx = x.bx and z.by_ between x.by_ and y.by_ group by 1, 2, 3)"
        weight = "(2 * h - n) * (t + 1) + n"
        out += walked(f"best{k}", f"v{k}, tt", f"case when gone then -1e15 else {weight} end" if mode == "forbid" else weight, 8)
        out += f", sum{k} as (select sum(v.n) as n, sum(v.h) as h from {parts(f'best{k}')} r join v{k} v on v.bx = r.bx and v.lo = r.lo and v.hi = r.hi)"
        out += f", d{k + 1} as (select d.bx, d.by_, " + ", ".join(f"case when d.gone or r.bx is not null then 0 else d.{c} end as {c}" for c in "nh") + f", d.gone or r.bx is not null as gone from d{k} d left join {parts(f'best{k}')} r on r.bx = d.bx and d.by_ between r.lo and r.hi)"
        met = " and ".join(["n > 0", *[f"(select 2 * h - n > 0 from sum{j})" for j in range(1, k + 1)]])
        rows.append(f"select {k} as rank, {f'(select path from best{k}) as region, ' if mode == 'forbid' else ''}n, h from sum{k} where {met}")
    return out + " " + " union all ".join(rows)


def orthoconvex_gain(grid: str, size: int, weight: str) -> str:
    """Recursion with two flags: the top may still rise, the bottom may still fall."""
    return f"""with recursive {grid}{SPANS}, w as (select bx, lo, hi, cast({weight} as bigint) as g from v),
    f as (select bx, lo, hi, true as up, true as down, g as val from w where bx = 0
      union all
      select bx, lo, hi, up, down, max(val) from (
        select w.bx, w.lo, w.hi, f.up and w.hi >= f.hi as up, f.down and w.lo <= f.lo as down, w.g + f.val as val
        from f join w on w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi
        where (w.hi <= f.hi or f.up) and (w.lo >= f.lo or f.down)
        union all
        select w.bx, w.lo, w.hi, true, true, w.g from (select distinct bx from f) q join w on w.bx = q.bx + 1
      ) where bx < {size} group by bx, lo, hi, up, down)
    select max(val) as gain from f"""


def orthoconvex_region(grid: str, size: int) -> str:
    """The same with the region itself as text; of equal gains the larger support."""
    one = "w.bx || ':' || w.lo || '-' || w.hi"
    return f"""with recursive {grid}{SPANS}, tt as (select sum(n) as t from d), w as (select bx, lo, hi, n, h, cast(2 * h - n as hugeint) * (t + 1) + n as g from v, tt),
    f as (select w.bx, w.lo, w.hi, true as up, true as down, struct_pack(val := w.g, n := w.n, h := w.h, path := {one}) as s from w where w.bx = 0
      union all
      select bx, lo, hi, up, down, arg_max(s, s.val) from (
        select w.bx, w.lo, w.hi, f.up and w.hi >= f.hi as up, f.down and w.lo <= f.lo as down, struct_pack(val := w.g + f.s.val, n := w.n + f.s.n, h := w.h + f.s.h, path := f.s.path || ' ' || {one}) as s
        from f join w on w.bx = f.bx + 1 and w.lo <= f.hi and f.lo <= w.hi where (w.hi <= f.hi or f.up) and (w.lo >= f.lo or f.down)
        union all
        select w.bx, w.lo, w.hi, true, true, struct_pack(val := w.g, n := w.n, h := w.h, path := {one}) from (select distinct bx from f) q join w on w.bx = q.bx + 1
      ) where bx < {size} group by bx, lo, hi, up, down)
    select s.path as region, s.n as n, s.h as h, 2 * s.h - s.n as gain from (select arg_max(s, s.val) as s from f)"""


def rule(lhs: str, rhs: str) -> str:
    return f"""select total, support, hit, support / total as share, hit / support as confidence, hits / total as base_rate, (hit / support) / (hits / total) as lift from
    (select count(*) as total, count(*) filter (where {lhs}) as support, count(*) filter (where ({lhs}) and ({rhs})) as hit, count(*) filter (where {rhs}) as hits from lineitem)"""


def _pairs() -> str:
    pairs = [(a, b) for i, a in enumerate(ATTRS) for b in ATTRS[i + 1 :]]
    extra = ", ".join(f"({c}) as o_{k}" for k, c in OBJECTIVES.items())
    parts = [f"select '{a},{b}=>{k}' as task, {a} as bx, {b} as by, count(*) as n, count(*) filter (where o_{k}) as h from b group by 2, 3" for a, b in pairs for k in OBJECTIVES]
    return f"with {bucketed('lineitem', {a: a for a in ATTRS}, 6, extra)} " + " union all ".join(parts)


INSIDE = " or ".join(f"(bx = {c} and by_ between {a} and {b})" for c, a, b in REGION)
EVENTS = "select *, epoch(ts) as t from events"
WEEKS = "(select datediff('day', timestamp '1995-01-01', o_orderdate) // 7 as week, * from lineitem join orders on l_orderkey = o_orderkey)"
GRID = f"with {QTY} select bx, by_ as by, n, h from g"


def oracle_sql() -> dict[str, str]:
    gain2 = xmono_region(QTY, 8)
    rect = f"with {QTY}{rectangles()} select c1, c2, lo as r1, hi as r2, n, h from r"
    widest, purest = " select n, h from stamps where 5 * h >= 3 * n order by n desc limit 1", " select n, h from stamps where 10 * n >= (select t from tt) order by h * 1.0 / n desc, n desc limit 1"
    one_sweep = lambda cls: swept(QTY, 8, 50, cls) + " select p, 50 * h - p * n as gain from stamps"
    line = f"with {BALANCE}{runs('5 * h - n')}"
    rate = "(h * 1.0 / n)"
    flags = f"with {bucketed('lineitem', {'bx': 'l_quantity', 'by_': 'l_extendedprice'}, 8, 'l_returnflag')}"
    hull = frontier(TINY, 4) + CORNERS
    level = "grouping(l_returnflag, l_linestatus) as level, count(*) filter (where l_quantity between 10 and 30) as support, count(*) filter (where l_quantity between 10 and 30 and " + TRIANGLE + ") as hit from lineitem"
    out = {
        "rule_stats_bool": rule("l_linestatus = 'F'", "l_returnflag = 'R'"),
        "rule_stats_range": rule("l_quantity between 10 and 30", "l_returnflag = 'R'"),
        "rule_stats_rect": rule("l_quantity between 10 and 30 and l_extendedprice between 20000 and 60000", "l_returnflag = 'R'"),
        "rule_stats_region": f"with {QTY}, s as (select sum(n) as total, sum(n) filter (where {INSIDE}) as support, sum(h) filter (where {INSIDE}) as hit, sum(h) as hits from g) select total, support, hit, support / total as share, hit / support as confidence, hits / total as base_rate, (hit / support) / (hits / total) as lift from s",
        "histogram_qty": f"with {bucketed('lineitem', {'bx': 'l_quantity'}, 8, f'({TRIANGLE}) as c')} select bx as b, count(*) as n, count(*) filter (where c) as h from b group by 1",
        "grid_qty_price": GRID, "grid_merged": GRID,
        "grid_pairs_gsets": _pairs(),
        "grid_pairs_dense": f"select replace(task, '=>r', '') as task, bx, \"by\", n, h from ({_pairs()}) where task like '%=>r'",
        "grid_numeric_part": f"with {bucketed('part', {'bx': 'p_partkey', 'by_': 'p_size'}, 6, 'round(p_retailprice * 10) as y')} select bx, by_ as by, count(*) as n, sum(y) as sy, sum(y * y) as syy from b group by 1, 2",
        "bucket_join": f"with {bucketed('lineitem', {'bx': 'l_quantity'}, 8, '1 as one')} select bx as b, count(*) as n from b group by 1",
        "grid_pivot": f"with {QTY} select by_ as by, " + ", ".join(f"sum(n) filter (where bx = {i}) as c{i}" for i in range(8)) + " from g group by 1",
        "range_gain": line + " select gain, n, h from s order by gain desc, n desc limit 1",
        "range_widest": f"with {BALANCE}{runs('50 * h - 11 * n')} select lo, hi, n, h from s where gain >= 0 order by n desc, lo limit 1",
        "range_purest": line + f" select lo, hi, n, h from s where n >= 200 order by {rate} desc, n desc limit 1",
        "rect_gain": rect + " order by 2 * h - n desc, n desc limit 1",
        "rect_widest": rect + " where 5 * h >= 3 * n order by n desc, h desc limit 1",
        "rect_purest": rect + f" where 10 * n >= (select sum(n) from g) order by {rate} desc, n desc limit 1",
        "xmono_gain": gain2, "xmono_gain_monotone": gain2, "xmono_gain_dense": gain2,
        "xmono_gain_low": xmono_region(QTY, 8, "n - 2 * h"),
        "xmono_gain_y": xmono_region(cells("lineitem", "l_extendedprice", "l_quantity", 8, TRIANGLE), 8),
        "xmono_smoothed": xmono_region(QTY, 8).split(" select (select path")[0] + f", p as (select * from {parts('best')}), near as (select bx, list(lo) over w as a, list(hi) over w as z from p window w as (order by bx rows between 1 preceding and 1 following)), "
        "moved as (select bx, list_sort(a)[len(a) // 2 + 1] as x, list_sort(z)[len(z) // 2 + 1] as y from near) select (select sum(v.n) from p join v using (bx, lo, hi)) as n, (select sum(v.h) from p join v using (bx, lo, hi)) as h, sum(d.n) as smooth_n, sum(d.h) as smooth_h from moved m join d on d.bx = m.bx and d.by_ between least(x, y) and greatest(x, y)",
        "xmono_binarised": "select n, h, gain from (" + xmono_region(cells("part", "p_partkey", "p_size", 8, "p_retailprice >= 950"), 8) + ")",
        "xmono_sweep_qty": one_sweep("xmono"), "orthoconvex_sweep_qty": one_sweep("orthoconvex"),
        "xmono_widest_qty": swept(QTY, 8, 2000) + widest, "xmono_purest_qty": swept(QTY, 8, 2000) + purest,
        "orthoconvex_widest": swept(QTY, 8, 1000, "orthoconvex") + widest, "orthoconvex_purest": swept(QTY, 8, 1000, "orthoconvex") + purest,
        "secondary_top3": secondary("forbid"), "secondary_zero": secondary("zero"),
        "tree_root_xmono": tree_root(ATTRS[:3], "xmono"), "tree_root_orthoconvex": tree_root(ATTRS[:3], "orthoconvex"),
        "cut_tree_nodes": small_tree(ATTRS[:3], True), "range_tree_nodes": small_tree(ATTRS[:3], False),
        "best_pair": "select task, round(x, 9) as impurity, least(n, rows - n) as smaller from (" + " union all ".join(
            f"select '{a},{b}=>f' as task, * from ({purest_split(cells('lineitem', a, b, 8, TRIANGLE), 8, 'gini', 'xmono')} select * from best)" for i, a in enumerate(ATTRS) for b in ATTRS[i + 1 :]
        ) + ") order by round(x, 9), task limit 1",
        "regtree_range_nodes": small_regression_tree(), "w2": w2(), "w3": w3(), "w14": w14(), "w16": w16(),
        "split_variance": swept(
            bucketed("part", {"bx": "p_partkey", "by_": "p_size"}, 10, "round(p_retailprice * 10) as y") + ", g as (select bx, by_, count(*) as n, sum(y) as h from b group by 1, 2), q as (select sum(y * y) as q from b), "
            "d as (select x.i as bx, y.i as by_, coalesce(g.n, 0) as n, coalesce(g.h, 0) as h from range(10) x(i), range(10) y(i) left join g on g.bx = x.i and g.by_ = y.i)", 10, 400, "orthoconvex", (1, -1), "h", "9000", "10000"
        ) + ", u as (select sum(n) as n, sum(h) as h from d) select round((q - s.h * s.h / s.n - (u.h - s.h) * (u.h - s.h) / (u.n - s.n)) / u.n, 6) as impurity, least(s.n, u.n - s.n) as smaller from stamps s, u, q where s.n < u.n order by 1 limit 1",
        "scaled_rgb": f"with {QTY}, u as (select sum(h) * 1.0 / sum(n) as base from g), c as (select bx, by_, pow(least(h * 1.0 / n / (2 * base), 1.0), 0.7) as red, 0.25 + 0.75 * percent_rank() over (order by n) as light from g, u) select bx, by_ as by, cast(floor(red * light * 255) as int) as r, cast(floor((1 - red) * light * 255) as int) as g, 0 as b from c",
        "approximation_gap": hull + ", near as (select max(k) as n from corner where 4 * t >= k), best as (select max(k) as exact_n from p where 4 * t >= k) select 'c_acctbal,c_nationkey=>c' as task, n, exact_n, round(1 - coalesce(n, 0) * 1.0 / exact_n, 6) as gap from near, best",
        "hull_collected": hull + " select string_agg(t || '/' || k, ' ' order by k) as corners from corner",
        "spiral_grid": f"with {cells('lineitem', 'l_quantity', 'l_extendedprice', 20, TRIANGLE)}, p as (select *, least(bx, by_, 19 - bx, 19 - by_) as k from g), r as (select *, 19 - 2 * k as s, 400 - (20 - 2 * k) * (20 - 2 * k) as done, bx - k as c, by_ - k as u from p) "
        "select bx, by_ as by, done + 1 + case when c = 0 then u when u = s then s + c when c = s then 2 * s + (s - u) else 3 * s + (s - c) end as step, n, h from r",
        "xmono_exact_widest": frontier(TINY, 4) + " select k as n, t as h from p where 4 * t >= k order by k desc limit 1",
        "xmono_exact_purest": frontier(TINY, 4) + " select k as n, t as h from p where k >= 60 order by t * 1.0 / k desc, k desc limit 1",
        "hull_vertices": hull + " select k as n, t as h from corner",
        "hull_widest": hull + " select k as n, t as h from corner where 40 * t >= 9 * k order by k desc limit 1",
        "hull_purest": hull + " select k as n, t as h from corner where 4 * k >= (select sum(n) from g) order by t * 1.0 / k desc limit 1",
        "hull_bracket": hull + ", o as (select k, t, 40 * t >= 9 * k as good from corner) select n, h, fail_n, fail_h from (select k as n, t as h from o where good order by k desc limit 1), (select k as fail_n, t as fail_h from o, (select max(k) as top from o where good) where k > top order by k limit 1)",
        "hull_sweep": frontier(TINY, 4) + " select i as p, max(50 * t - i * k) as gain from p, range(51) r(i) group by 1",
        "orthoconvex_gain": orthoconvex_gain(TINY, 4, "5 * h - n"),
        "orthoconvex_gain_qty": orthoconvex_region(QTY, 8),
        "cell_threshold": f"with {QTY} select bx, by_ as by, n, h from g where 2 * h >= n",
        "column_union": f"with {QTY}{SPANS} select bx, max(2 * h - n) as gain from v group by 1",
        "positive_bound": f"with {QTY} select sum(greatest(2 * h - n, 0)) as bound from g",
        "split_entropy": split("entropy"), "split_gini": split("gini"), "split_gini_bound": split("gini"),
        "measures_columns": f"with {QTY} select bx, by_ as by, " + ", ".join(f"round({mean_impurity(k, 'n', 'h', 'u.tn', 'u.th')}, 9) as {k}" for k in ("entropy", "gini", "variance")) + " from g, (select sum(n) as tn, sum(h) as th from g) u",
        "cut_tree_root": f"with {bucketed('lineitem', {'bx': 'l_quantity'}, 8, f'({TRIANGLE}) as c')}, g as (select bx, count(*) as n, count(*) filter (where c) as h from b group by 1), "
        f"s as (select bx, sum(n) over (order by bx) as n, sum(h) over (order by bx) as h from g), u as (select sum(n) as tn, sum(h) as th from g), c as (select s.n, s.h from s, u where s.n < u.tn order by {mean_impurity('gini', 's.n', 's.h', 'u.tn', 'u.th')} limit 1) "
        "select 1 as node, tn as n, th as h from u union all select 2, n, h from c union all select 3, tn - n, th - h from c, u",
        "boolean_rules": "with i as (select distinct l_orderkey as o, p_type as t from lineitem join part on l_partkey = p_partkey), m as (select greatest(1, count(*) // 20) as least from orders), "
        "one as (select t, count(*) as n from i group by 1), two as (select a.t as lhs, b.t as target, count(*) as hit from i a join i b on a.o = b.o and a.t <> b.t group by 1, 2) "
        "select lhs, target, one.n as support, hit, round(hit / one.n, 9) as confidence from two join one on one.t = lhs, m where hit >= least and one.n >= least and hit / one.n >= 0.3",
        "raw_rgb": f"with {QTY}, m as (select max(n) as top from g) select bx, by_ as by, h * 255 // top as r, (n - h) * 255 // top as g, 0 as b from g, m",
        "weekly_rollup": f"select week, min(month(o_orderdate)) as month, min(year(o_orderdate)) as year, count(*) as items, count(distinct o_orderkey) as orders, count(distinct o_custkey) as customers, round(avg(l_quantity), 6) as mean_qty, max(l_extendedprice) as max_price, sum(cast(round(l_extendedprice * (1 - l_discount) * 100) as bigint)) as revenue_cents from {WEEKS} group by 1",
        "customer_profile": "select c_custkey, coalesce(datediff('day', min(o_orderdate), max(o_orderdate)), 0) as tenure, count(*) filter (where o_orderpriority = '1-URGENT' and o_totalprice > 250000) > 0 as urgent, count(o_orderkey) as orders from customer left join orders on c_custkey = o_custkey group by 1",
        "credit_balanced": "select good, min(n) over () as n from (select cast(embedding[1] as double) + cast(embedding[2] as double) > 0 as good, count(*) as n from embeddings group by 1)",
        "events_windows": "select strftime(ts, '%Y-%m-%d') as day, hour(ts) as bx, cast(floor(value / 100) as int) as by, count(*) as n, count(*) filter (where event_type = 'purchase') as h from events group by 1, 2, 3",
        "events_sessions": "with a as (select user_id, ts, case when ts < lag(ts) over (partition by user_id order by ts, event_id) + interval 6 hours then 0 else 1 end as fresh from events), s as (select user_id, sum(fresh) over (partition by user_id order by ts rows unbounded preceding) as k from a), n as (select user_id, k, count(*) as n from s group by 1, 2) select user_id, count(*) as sessions, max(n) as longest from n group by 1",
        "asof_events": f"select event_id, cast(floor(epoch(ts)) as bigint) - cast(floor(epoch(max(case when event_type = 'purchase' then ts end) over (partition by user_id order by ts, event_id rows unbounded preceding))) as bigint) as since from ({EVENTS})",
        "events_after_purchase": "select a.user_id, count(*) as pairs from events a join events b on a.user_id = b.user_id and a.event_type = 'purchase' and b.event_type <> 'purchase' and b.ts between a.ts and a.ts + interval 60 minutes group by 1",
        "events_trailing": "select event_id, sum(cast(json_extract(props, '$.k') as int)) over (partition by user_id order by cast(floor(epoch(ts)) as bigint) range between 604800 preceding and current row) as trailing from events",
        "weekly_lags": f"select week, r - lag(r) over (order by week) as change from (select week, sum(cast(round(l_extendedprice * (1 - l_discount) * 100) as bigint)) as r from {WEEKS} group by 1)",
        "docs_toxic_grid": "with x as (select n_chars, len(regexp_extract_all(text, '[^ \\t\\n\\r]+')) as n_words, toxic, quality from documents join labels using (doc_id)), "
        + bucketed("x", {"bx": "n_chars", "by_": "n_words"}, 6, "toxic, quality")
        + " select 'toxic' as objective, bx, by_ as by, count(*) as n, count(*) filter (where toxic = 1) as h from b group by 2, 3 union all select 'quality', bx, by_, count(*), count(*) filter (where quality = 1) from b group by 2, 3",
        "conv_role_gain": xmono_gain(cells("conversations", "turn", "length(text)", 8, "role = 'user'"), 8, "2 * h - n") + " select x as gain from m",
        "pages_grid": "with x as (select length(html) as html_length, (length(html) - length(replace(html, '<a ', ''))) // 3 as links, contains(url, '/en/') as en from pages), " + bucketed("x", {"bx": "html_length", "by_": "links"}, 5, "en") + " select bx, by_ as by, count(*) as n, count(*) filter (where en) as h from b group by 1, 2",
        "region_semi_join": flags + f" select l_returnflag, count(*) as n from b where {INSIDE} group by 1",
        "region_anti_join": flags + f" select l_returnflag, count(*) as n from b where not ({INSIDE}) group by 1",
        "set_diff_regions": f"with {QTY} select bx, by_ as by from g where 2 * h >= n except all select bx, by_ from g where 5 * h >= 3 * n",
        "cube_conf": f"select l_returnflag, l_linestatus, {level} group by cube (l_returnflag, l_linestatus)",
        "rollup_conf": f"select l_returnflag, l_linestatus, {level} group by rollup (l_returnflag, l_linestatus)",
        "side_stats": "select p_size between 10 and 20 as inside, count(*) as n, round(avg(p_retailprice), 6) as mean, round(var_pop(p_retailprice), 6) as variance, round(corr(p_retailprice, p_partkey), 6) as corr from part group by 1",
    }
    kernels = {f"range_gain_{k}": out["range_gain"] for k in ("linear", "quadratic", "cubic", "divide")}
    return out | kernels | {"rect_gain_kernel": out["rect_gain"], "hull_widest_bisect": out["hull_widest"], "hull_sweep_join": out["hull_sweep"], "hull_lookup": out["hull_sweep"], "rect_gain_naive": out["rect_gain"]}
