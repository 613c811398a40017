"""DuckDB text of the route queries: the same rows from SQL alone. Builders of common parts, then one text per query."""

from __future__ import annotations

POINTS = {
    "orders": ("orders", "o_orderkey", "o_totalprice", "epoch_us(o_orderdate)"),
    "lineitem": ("lineitem", "((l_orderkey * 10 + l_linenumber) * 100000 + l_partkey) * 10000 + l_suppkey", "l_extendedprice", "epoch_us(l_shipdate)"),
    "events": ("events", "event_id", "epoch_us(ts)", "value"),
    "customer": ("customer", "c_custkey", "c_acctbal", "c_custkey"),
    "part": ("part", "p_partkey", "p_retailprice", "p_size"),
    "supplier": ("supplier", "s_suppkey", "s_acctbal", "s_suppkey"),
    "embeddings": ("embeddings", "vec_id", "embedding[1]", "embedding[2]"),
}


def halves(point: str) -> tuple[str, str]:
    """x and y of ``"x,y"``, parted at the only comma outside brackets."""
    depth = 0
    for i, c in enumerate(point):
        depth += (c in "([") - (c in ")]")
        if c == "," and not depth:
            return point[:i], point[i + 1 :]
    raise ValueError(point)


def dist(a: str, b: str) -> str:
    (ax, ay), (bx, by) = halves(a), halves(b)
    return f"sqrt(({ax} - {bx}) * ({ax} - {bx}) + ({ay} - {by}) * ({ay} - {by}))"


def along(p: str, a: str, b: str) -> str:
    (px, py), (ax, ay), (bx, by) = halves(p), halves(a), halves(b)
    return (
        f"coalesce(least(1e0, greatest(0e0, (({px} - {ax}) * ({bx} - {ax}) + ({py} - {ay}) * ({by} - {ay})) / "
        f"nullif(({bx} - {ax}) * ({bx} - {ax}) + ({by} - {ay}) * ({by} - {ay}), 0e0))), 0e0)"
    )


def segment(p: str, a: str, b: str) -> str:
    (ax, ay), (bx, by) = halves(a), halves(b)
    t = along(p, a, b)
    return dist(p, f"({ax} + {t} * ({bx} - {ax})),({ay} + {t} * ({by} - {ay}))")


def focal(p: str, a: str, b: str) -> str:
    return f"({dist(p, a)} + {dist(p, b)})"


def points(name: str) -> str:
    table, key, u, v = POINTS[name]
    return (
        f"raw AS (SELECT {key} AS id, CAST({u} AS DOUBLE) AS u, CAST({v} AS DOUBLE) AS v FROM {table}),\n"
        "lim AS (SELECT min(u) AS u0, max(u) AS u1, min(v) AS v0, max(v) AS v1 FROM raw),\n"
        "p AS (SELECT id, 1e4 * (u - u0) / (u1 - u0) AS x, 1e4 * (v - v0) / (v1 - v0) AS y FROM raw, lim)"
    )


def ends(target: float = 3000.0, pairs: str = "pair = 5") -> str:
    return (
        "marks AS (SELECT n AS pair, (SELECT min(id) FROM p) + (((SELECT max(id) FROM p) - (SELECT min(id) FROM p)) * n) // 10 AS mark FROM range(10) t(n)),\n"
        f"starts AS (SELECT pair, id AS s_id, x AS sx, y AS sy FROM p, marks WHERE id >= mark AND {pairs} QUALIFY row_number() OVER (PARTITION BY pair ORDER BY id, x, y) = 1),\n"
        f"e AS (SELECT pair, s_id, sx, sy, id AS d_id, x AS dx, y AS dy FROM p, starts QUALIFY row_number() OVER (PARTITION BY pair ORDER BY abs({dist('x,y', 'sx,sy')} - {target!r}), id, x, y) = 1)"
    )


def over(name: str, body: str, target: float = 3000.0, pairs: str = "pair = 5", recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' * recursive}{points(name)},\n{ends(target, pairs)},\nf AS (SELECT p.*, e.*, {focal('x,y', 'sx,sy', 'dx,dy')} AS focal, {dist('sx,sy', 'dx,dy')} AS chord FROM p, e)\n{body}"


_FREE = "id <> s_id AND id <> d_id"


def greedy(a: float) -> str:
    aim = "(g.x + (e.dx - g.x) * {a} / {w}),(g.y + (e.dy - g.y) * {a} / {w})".format(a=repr(float(a)), w=dist("g.x,g.y", "e.dx,e.dy"))
    return (
        f", g AS (SELECT 0 AS seq, s_id AS id, sx AS x, sy AS y, [s_id, d_id] AS seen FROM e UNION ALL\n"
        f"SELECT seq + 1, id, x, y, list_append(seen, id) FROM (SELECT g.seq, g.seen, p.id, p.x, p.y, row_number() OVER (ORDER BY {dist('p.x,p.y', aim)}, p.id) AS k\n"
        f"FROM g, e, p WHERE {dist('g.x,g.y', 'e.dx,e.dy')} > {float(a)!r} AND {dist('p.x,p.y', 'g.x,g.y')} <= {float(a)!r} AND NOT list_contains(g.seen, p.id)) n WHERE k = 1),\n"
        "path AS (SELECT seq, id, x, y FROM g UNION ALL SELECT (SELECT max(seq) + 1 FROM g), d_id, dx, dy FROM e)"
    )


_END = "[{'id': s_id, 'x': sx, 'y': sy}, {'id': d_id, 'x': dx, 'y': dy}]"
_UNNESTED = ", path AS (SELECT n - 1 AS seq, route[n].id AS id, route[n].x AS x, route[n].y AS y FROM (SELECT route FROM r ORDER BY i DESC LIMIT 1) z, range(1, 200) t(n) WHERE n <= len(route))"


def split(a: float) -> str:
    leg = dist("route[j].x,route[j].y", "route[j + 1].x,route[j + 1].y")
    key = segment("p.x,p.y", "r.route[r.pos].x,r.route[r.pos].y", "r.route[r.pos + 1].x,r.route[r.pos + 1].y")
    return (
        f", r AS (SELECT 0 AS i, {_END} AS route FROM e UNION ALL\n"
        "SELECT i + 1, list_concat(list_concat(route[1:pos], [{'id': id, 'x': x, 'y': y}]), route[pos + 1:]) FROM (\n"
        f"SELECT r.i, r.route, r.pos, p.id, p.x, p.y, row_number() OVER (ORDER BY {key}, p.id) AS k\n"
        f"FROM (SELECT i, route, list_position(list_transform(range(1, len(route)), lambda j: {leg} > {float(a)!r}), true) AS pos FROM r) r, p\n"
        "WHERE r.pos > 0 AND NOT list_contains(list_transform(r.route, lambda q: q.id), p.id)) n WHERE k = 1)" + _UNNESTED
    )


def inserted(k: int, key: str) -> str:
    at = ("p.x,p.y", "r.route[j].x,r.route[j].y", "r.route[j + 1].x,r.route[j + 1].y")
    detour = f"{focal(*at)} - {dist(at[1], at[2])}"
    value = segment(*at) if key == "diversion" else focal(*at) if key == "focal_sum" else detour
    return (
        f", r AS (SELECT 0 AS i, {_END} AS route FROM e UNION ALL\n"
        "SELECT i + 1, list_concat(list_concat(route[1:j], [{'id': id, 'x': x, 'y': y}]), route[j + 1:]) FROM (\n"
        f"SELECT r.i, r.route, j, p.id, p.x, p.y, row_number() OVER (ORDER BY {value}, {detour}, j, p.id) AS k\n"
        f"FROM r, range(1, 12) t(j), p WHERE j < len(r.route) AND r.i < {k} AND NOT list_contains(list_transform(r.route, lambda q: q.id), p.id)) n WHERE k = 1)" + _UNNESTED
    )


def slab_tiles(name: str, per_tile: int = 85) -> str:
    """``t(id, x, y, tile)``: slabs of equal counts by x, runs of a page by y in each."""
    return (
        f"{points(name)},\nsz AS (SELECT count(*) AS n, greatest(1, CAST(round(sqrt(count(*) / {per_tile}e0)) AS BIGINT)) AS slabs FROM p),\n"
        f"pr AS (SELECT (n + slabs - 1) // slabs AS per, ((n + slabs - 1) // slabs + {per_tile - 1}) // {per_tile} AS runs FROM sz),\n"
        "rk AS (SELECT id, x, y, row_number() OVER (ORDER BY x, id, y) - 1 AS i FROM p),\n"
        "sl AS (SELECT id, x, y, i // per AS slab, per, runs FROM rk, pr),\n"
        f"t AS (SELECT id, x, y, slab * runs + (row_number() OVER (ORDER BY slab, y, id, x) - 1 - slab * per) // {per_tile} AS tile FROM sl)"
    )


def curve_tiles(name: str, per_tile: int = 85) -> str:
    """The same along the Z-order of both coordinates on 16 bits."""
    q = lambda c: f"CAST(floor({c} * 6.5535e0) AS BIGINT)"
    key = " + ".join(f"((({q(c)} >> {b}) & 1) << {2 * b + at})" for b in range(16) for at, c in enumerate("xy"))
    return f"{points(name)},\nk AS (SELECT id, x, y, {key} AS key FROM p),\nt AS (SELECT id, x, y, (row_number() OVER (ORDER BY key, id, x, y) - 1) // {per_tile} AS tile FROM k)"


DIRECTORY = "SELECT tile, round(min(x), 6) AS xmin, round(min(y), 6) AS ymin, round(max(x), 6) AS xmax, round(max(y), 6) AS ymax, count(*) AS n FROM t GROUP BY tile"


def stop_sweep(name: str, targets: tuple[float, ...], ks: tuple[int, ...], methods: tuple[str, ...]) -> str:
    """Deviation and pruned share of the insertion heuristics (and the chord's points) against distinct-stop optima, averaged per setting.

    All pairs at once. A heuristic with more stops continues the one with fewer, so one recursion gives
    every k. The optimum is the best walk inside the shortest heuristic's ellipse; none of these returns
    to a stop.
    """
    most = max(ks)
    at = ("p.x,p.y", "r.route[j].x,r.route[j].y", "r.route[j + 1].x,r.route[j + 1].y")
    keys = {"stops_by_diversion": segment(*at), "stops_by_focal_sum": focal(*at)}
    out = [f"WITH RECURSIVE {_all_ends(name, targets)}"]
    hops = lambda route: f"list_sum(list_transform(range(1, len({route})), lambda j: {dist(f'{route}[j].x,{route}[j].y', f'{route}[j + 1].x,{route}[j + 1].y')}))"
    lengths = []
    for i, method in enumerate(m for m in methods if m in keys):
        detour = f"{focal(*at)} - {dist(at[1], at[2])}"
        out.append(
            f"r{i} AS (SELECT pair, target, 0 AS i, {_END} AS route FROM e UNION ALL\n"
            "SELECT pair, target, i + 1, list_concat(list_concat(route[1:b.j], [{'id': b.id, 'x': b.x, 'y': b.y}]), route[b.j + 1:]) FROM (\n"
            f"SELECT r.pair, r.target, r.i, r.route, min(struct_pack(v := {keys[method]}, d := {detour}, j := j, id := p.id, x := p.x, y := p.y)) AS b\n"
            f"FROM r{i} r, range(1, {most + 2}) t(j), p WHERE j < len(r.route) AND r.i < {most} AND NOT list_contains(list_transform(r.route, lambda q: q.id), p.id) GROUP BY r.pair, r.target, r.i, r.route) n)"
        )
        lengths.append(f"SELECT '{method}' AS method, pair, target, i AS k, {hops('route')} AS l FROM r{i} WHERE i IN {(*ks, -1)}")
    if "chord_nearest" in methods:
        key = segment("x,y", "sx,sy", "dx,dy")
        out.append(f"near AS (SELECT e.*, id, x, y, row_number() OVER (PARTITION BY pair, target ORDER BY {key}, id) AS nth FROM p, e WHERE id <> s_id AND id <> d_id QUALIFY nth <= {most})")
        order = along("x,y", "sx,sy", "dx,dy")
        path = "list_concat([{'x': any_value(sx), 'y': any_value(sy)}], list_concat(list({'x': x, 'y': y} ORDER BY " + order + ", id), [{'x': any_value(dx), 'y': any_value(dy)}]))"
        out.append(f"chord AS (SELECT pair, target, c.k, {path} AS route FROM near, (SELECT unnest({list(ks)}) AS k) c WHERE nth <= c.k GROUP BY pair, target, c.k)")
        lengths.append(f"SELECT 'chord_nearest' AS method, pair, target, k, {hops('route')} AS l FROM chord")
    out.append("l AS (" + "\nUNION ALL ".join(lengths) + ")")
    out.append("widest AS (SELECT pair, target, max(l) AS l FROM (SELECT pair, target, k, min(l) AS l FROM l GROUP BY ALL) GROUP BY ALL)")
    free = "p.id <> e.s_id AND p.id <> e.d_id"
    out.append(f"inside AS (SELECT e.pair, e.target, p.id, p.x, p.y, {dist('p.x,p.y', 'sx,sy')} AS first, {dist('p.x,p.y', 'dx,dy')} AS rest FROM p, e JOIN widest w ON w.pair = e.pair AND w.target = e.target WHERE {free} AND {focal('p.x,p.y', 'sx,sy', 'dx,dy')} <= w.l * (1e0 + 1e-12))")
    out.append("h1 AS (SELECT pair, target, id, x, y, rest, first AS g FROM inside)")
    for i in range(2, most + 1):
        hop = dist("q.x,q.y", "h.x,h.y")
        out.append(f"h{i} AS (SELECT q.pair, q.target, q.id, q.x, q.y, q.rest, min(h.g + {hop}) AS g FROM h{i - 1} h JOIN inside q ON q.pair = h.pair AND q.target = h.target AND q.id <> h.id GROUP BY ALL)")
    out.append("best AS (" + " UNION ALL ".join(f"SELECT pair, target, {k} AS k, min(g + rest) AS l_exact FROM h{k} GROUP BY pair, target" for k in ks) + ")")
    out.append(f"held AS (SELECT l.method, l.pair, l.target, l.k, count(*) AS n FROM l JOIN e ON e.pair = l.pair AND e.target = l.target, p WHERE {free} AND {focal('p.x,p.y', 'sx,sy', 'dx,dy')} <= l.l * (1e0 + 1e-12) GROUP BY ALL)")
    value = "CAST(l.k AS DOUBLE)" if len(ks) > 1 else "l.target"
    dev = "100e0 * (l.l / least(b.l_exact, l.l) - 1e0)"
    return ",\n".join(out) + (
        f"\nSELECT l.method, {value} AS value, count(*) AS requests, count(l.l) AS answered, round(avg({dev}), 5) AS deviation_pct, round(max({dev}), 5) AS deviation_max,\n"
        "round(avg(100e0 * (1e0 - coalesce(h.n, 0) / (SELECT count(*) FROM p))), 6) AS prune_pct, round(avg(coalesce(h.n, 0)), 6) AS n_survivors, avg(l.k) AS n_stops\n"
        "FROM l JOIN best b USING (pair, target, k) LEFT JOIN held h USING (method, pair, target, k) GROUP BY ALL"
    )


def _all_ends(name: str, targets: tuple[float, ...]) -> str:
    """``e``: the ends of all ten pairs for all targets."""
    each = "\nUNION ALL ".join(
        f"SELECT pair, {t!r} AS target, s_id, sx, sy, id AS d_id, x AS dx, y AS dy FROM (SELECT * FROM p, starts QUALIFY row_number() OVER (PARTITION BY pair ORDER BY abs({dist('x,y', 'sx,sy')} - {t!r}), id, x, y) = 1)" for t in targets
    )
    return (
        f"{points(name)},\nmarks AS (SELECT n AS pair, (SELECT min(id) FROM p) + (((SELECT max(id) FROM p) - (SELECT min(id) FROM p)) * n) // 10 AS mark FROM range(10) t(n)),\n"
        "starts AS (SELECT pair, id AS s_id, x AS sx, y AS sy FROM p, marks WHERE id >= mark QUALIFY row_number() OVER (PARTITION BY pair ORDER BY id, x, y) = 1),\n"
        f"e AS ({each})"
    )


def autonomy_sweep(name: str, targets: tuple[float, ...], autonomies: tuple[float, ...], select: str = "") -> str:
    """Deviation and pruned share of both autonomy heuristics, averaged per setting, where no search has to step back (dense sets)."""
    state = "pair, target, a"
    aim = f"(g.x + (g.dx - g.x) * g.a / {dist('g.x,g.y', 'g.dx,g.dy')}),(g.y + (g.dy - g.y) * g.a / {dist('g.x,g.y', 'g.dx,g.dy')})"
    leg = dist("route[j].x,route[j].y", "route[j + 1].x,route[j + 1].y")
    key = segment("p.x,p.y", "r.route[r.pos].x,r.route[r.pos].y", "r.route[r.pos + 1].x,r.route[r.pos + 1].y")
    hop = dist("p.x,p.y", "l.x,l.y")
    value = "a" if len(autonomies) > 1 else "target"
    free = "p.id <> c.s_id AND p.id <> c.d_id"
    dev = "100e0 * (f.l / least(b.l_exact, f.l) - 1e0)"
    return ",\n".join([
        f"WITH RECURSIVE {_all_ends(name, targets)}",
        f"c AS (SELECT e.*, v.a FROM e, (SELECT unnest({[float(a) for a in autonomies]!r}) AS a) v)",
        "g AS (SELECT pair, target, a, sx AS x, sy AS y, dx, dy, [s_id, d_id] AS seen, 0e0 AS l FROM c UNION ALL\n"
        f"SELECT pair, target, a, b.x, b.y, dx, dy, list_append(seen, b.id), l + {dist('x,y', 'b.x,b.y')} FROM (\n"
        f"SELECT g.pair, g.target, g.a, g.x, g.y, g.dx, g.dy, g.seen, g.l, min(struct_pack(v := {dist('p.x,p.y', aim)}, id := p.id, x := p.x, y := p.y)) AS b FROM g, p\n"
        f"WHERE {dist('g.x,g.y', 'g.dx,g.dy')} > g.a AND {dist('p.x,p.y', 'g.x,g.y')} <= g.a AND NOT list_contains(g.seen, p.id) GROUP BY ALL) n)",
        f"r AS (SELECT pair, target, a, 0 AS i, {_END} AS route FROM c UNION ALL\n"
        "SELECT pair, target, a, i + 1, list_concat(list_concat(route[1:pos], [{'id': b.id, 'x': b.x, 'y': b.y}]), route[pos + 1:]) FROM (\n"
        f"SELECT r.pair, r.target, r.a, r.i, r.route, r.pos, min(struct_pack(v := {key}, id := p.id, x := p.x, y := p.y)) AS b\n"
        f"FROM (SELECT *, list_position(list_transform(range(1, len(route)), lambda j: {leg} > a), true) AS pos FROM r) r, p\n"
        "WHERE r.pos > 0 AND NOT list_contains(list_transform(r.route, lambda q: q.id), p.id) GROUP BY ALL) n)",
        f"f AS (SELECT 'greedy_reach' AS method, {state}, l + {dist('x,y', 'dx,dy')} AS l FROM g WHERE {dist('x,y', 'dx,dy')} <= a UNION ALL\n"
        f"SELECT 'split_segments', {state}, list_sum(list_transform(range(1, len(route)), lambda j: {leg})) FROM r QUALIFY row_number() OVER (PARTITION BY {state} ORDER BY i DESC) = 1)",
        f"w AS (SELECT {state}, min(l) AS l FROM f GROUP BY ALL)",
        f"inside AS (SELECT c.pair, c.target, c.a, p.id, p.x, p.y, {dist('p.x,p.y', 'dx,dy')} AS rest, w.l AS most FROM p, c JOIN w USING (pair, target, a) WHERE {free} AND {focal('p.x,p.y', 'sx,sy', 'dx,dy')} <= w.l * (1e0 + 1e-12))",
        f"l(pair, target, a, id, x, y, g) USING KEY (pair, target, a, id) AS (SELECT pair, target, a, CAST(-1 AS BIGINT), sx, sy, 0e0 FROM c UNION\n"
        f"SELECT p.pair, p.target, p.a, p.id, p.x, p.y, min(l.g + {hop}) FROM l JOIN inside p ON p.pair = l.pair AND p.target = l.target AND p.a = l.a AND {hop} <= l.a\n"
        "LEFT JOIN recurring.l o ON o.pair = p.pair AND o.target = p.target AND o.a = p.a AND o.id = p.id\n"
        f"WHERE l.g + {hop} + p.rest <= p.most * (1e0 + 1e-12) AND (o.g IS NULL OR l.g + {hop} < o.g) GROUP BY p.pair, p.target, p.a, p.id, p.x, p.y)",
        f"b AS (SELECT l.pair, l.target, l.a, min(l.g + {dist('l.x,l.y', 'c.dx,c.dy')}) AS l_exact FROM l JOIN c USING (pair, target, a) WHERE {dist('l.x,l.y', 'c.dx,c.dy')} <= l.a GROUP BY ALL)",
        f"h AS (SELECT f.method, f.pair, f.target, f.a, count(*) AS n FROM f JOIN c USING (pair, target, a), p WHERE {free} AND {focal('p.x,p.y', 'c.sx,c.sy', 'c.dx,c.dy')} <= f.l * (1e0 + 1e-12) GROUP BY ALL)",
    ]) + (
        f"\n{select}" if select else f"\nSELECT f.method, f.{value} AS value, count(*) AS requests, count(f.l) AS answered, CAST(0 AS BIGINT) AS fallbacks, round(avg({dev}), 5) AS deviation_pct, round(max({dev}), 5) AS deviation_max,\n"
        "round(avg(100e0 * (1e0 - coalesce(h.n, 0) / (SELECT count(*) FROM p))), 6) AS prune_pct, round(avg(coalesce(h.n, 0)), 6) AS n_survivors\n"
        "FROM f JOIN b USING (pair, target, a) LEFT JOIN h USING (method, pair, target, a) GROUP BY ALL"
    )


PATH = "\nSELECT CAST(seq AS INTEGER) AS seq, id AS point_id, round(x, 6) AS x, round(y, 6) AS y FROM path"


def shortest(a: float, share: float, ellipse: str = "", more: str = "") -> str:
    """Least length per point by keyed recursion inside an ellipse ``share`` times the chord long."""
    hop = dist("p.x,p.y", "l.x,l.y")
    return (
        f", inside AS (SELECT id, x, y, dx, dy, {dist('x,y', 'dx,dy')} AS rest, chord FROM f WHERE {ellipse or f'focal <= chord * {share!r}'} AND {_FREE}),\n"
        f"l(id, x, y, g) USING KEY (id) AS (SELECT CAST(-1 AS BIGINT), sx, sy, 0e0 FROM e UNION\n"
        f"SELECT p.id, p.x, p.y, min(l.g + {hop}) FROM l JOIN inside p ON {hop} <= {float(a)!r}{more} LEFT JOIN recurring.l o ON o.id = p.id\n"
        f"WHERE l.g + {hop} + p.rest <= p.chord * {share!r} AND (o.g IS NULL OR l.g + {hop} < o.g) GROUP BY p.id, p.x, p.y),\n"
        f"best AS (SELECT min(g + {dist('l.x,l.y', 'e.dx,e.dy')}) AS l_exact FROM l, e WHERE {dist('l.x,l.y', 'e.dx,e.dy')} <= {float(a)!r}{more})"
    )


def walks(k: int, share: float, ellipse: str = "") -> str:
    """Least walk of exactly ``k`` stops by one table per hop."""
    parts = [
        f", inside AS (SELECT id, x, y, {dist('x,y', 'sx,sy')} AS first, {dist('x,y', 'dx,dy')} AS rest FROM f WHERE {ellipse or f'focal <= chord * {share!r}'} AND {_FREE})",
        "h1 AS (SELECT id, x, y, rest, first AS g FROM inside)",
    ]
    for i in range(2, k + 1):
        hop = dist("q.x,q.y", "h.x,h.y")
        parts.append(f"h{i} AS (SELECT q.id, q.x, q.y, q.rest, min(h.g + {hop}) AS g FROM h{i - 1} h JOIN inside q ON q.id <> h.id GROUP BY q.id, q.x, q.y, q.rest)")
    parts.append(f"best AS (SELECT min(g + rest) AS l_exact FROM h{k})")
    return ",\n".join(parts)


LENGTH = "\nSELECT round(l_exact, 6) AS l_exact FROM best"
