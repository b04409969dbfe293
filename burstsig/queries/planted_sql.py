"""SQL of the planted log and of every step of the miner, as one chain of named subqueries.

The text is made from the same parameters as the Spark side (bursts, schedule,
filter taps), and states each step in its own way: joins, windows and recursion
where Spark uses arrays, higher-order functions and Arrow kernels.
"""

from __future__ import annotations

from ..operators.wavelet import _layout, taps
from ..sources import planting as P


def _values(rows) -> str:
    return "(VALUES " + ", ".join("(" + ", ".join(f"'{x}'" if isinstance(x, str) else repr(x) for x in r) + ")" for r in rows) + ")"


def log_chain(scene: int = 1, shift: int = 0, drift: int = 0) -> list[str]:
    """pb (bursts of runs), pj (jobs), plog (system log)."""
    apps = [a for a in P.SCENES[scene] if a != "F"]
    bursts = _values([b for a in apps for b in P.burst_list(a)])
    base = "CASE app " + " ".join(f"WHEN '{a}' THEN {P.BASE[a]}" for a in apps) + " END"
    first = "CASE app " + " ".join(f"WHEN '{a}' THEN {P.FIRST[a]}" for a in apps) + " END"
    most = "CASE app " + " ".join(f"WHEN '{a}' THEN {P.swing(a, drift)}" for a in apps) + " END"
    moved = f"CASE WHEN r=0 THEN 0 ELSE (11*r+7*j+3*r*j) % (2*({most})+1) - ({most}) END"
    out = [
        f"cb AS (SELECT * FROM {bursts} t(app, j, off, vol, len))",
        f"pb0 AS (SELECT app, r, j, off, vol, len, CASE WHEN r=0 THEN len ELSE (len*(8 + (5*r+2*j+{shift})%4 + CASE WHEN r>=8 THEN 4 ELSE 0 END)+7)//8 END AS len2, CASE WHEN r=0 THEN 0 ELSE (7*r+3*j+j//2+{shift})%3 + CASE WHEN r>=8 THEN 12 ELSE 0 END END AS dl FROM cb, range(10) q(r))",
        f"pb AS (SELECT app, r, j, vol, len2, off + sum(dl) OVER w + sum(len2-len) OVER w - (len2-len) + {moved} AS start, {P.CYCLE}*r + {first} + CASE WHEN app='T' THEN (53*r*r)%400 ELSE 0 END + {137 * (shift > 0)} AS t0, {base} + sum(dl) OVER a + sum(len2-len) OVER a AS ticks FROM pb0 WINDOW w AS (PARTITION BY app, r ORDER BY j), a AS (PARTITION BY app, r))",
        "pj AS (SELECT app, r, min(t0)::BIGINT AS start_tick, (min(t0)+min(ticks))::BIGINT AS end_tick FROM pb GROUP BY 1,2)",
        "own AS (SELECT (t0+start+k)::BIGINT AS tick, ((vol*(k+1))//len2 - (vol*k)//len2) AS amt FROM pb, range(200) q(k) WHERE k < len2)",
        "bg0 AS (SELECT (floor(epoch(ts))::BIGINT-1704067200)//96 AS tick, (round(value*100)::BIGINT*120000)//(100*(SELECT count(*) FROM events)) AS amt FROM events)",
        "bg AS (SELECT tick, amt * CASE WHEN EXISTS (SELECT 1 FROM pj WHERE r>=8 AND tick>=start_tick AND tick<end_tick) THEN 4 ELSE 1 END AS amt FROM bg0)",
    ]
    parts = "SELECT tick, amt FROM own UNION ALL SELECT tick, amt FROM bg"
    if "F" in P.SCENES[scene]:
        out.append(f"fb AS (SELECT * FROM {_values([b for b in P.burst_list('F')])} t(app, j, off, vol, len))")
        parts += f" UNION ALL SELECT 100+{P.CYCLE}*r+(71*r)%300+off+k, (vol*(k+1))//len-(vol*k)//len FROM fb, (VALUES (1),(4),(7)) x(r), range(50) q(k) WHERE k<len"
    out.append(f"plog AS MATERIALIZED (SELECT tick::BIGINT AS tick, sum(amt)::BIGINT AS amt FROM ({parts}) GROUP BY 1)")
    return out


def truth_chain(apps: tuple[str, ...]) -> list[str]:
    rows = [b for a in apps for b in P.burst_list(a)]
    return [f"tb AS (SELECT * FROM {_values(rows)} t(app, j, off, vol, len))", "tr AS (SELECT app, (off+k)::BIGINT AS tick, ((vol*(k+1))//len-(vol*k)//len)::BIGINT AS amt FROM tb, range(200) q(k) WHERE k<len)"]


def cut_chain(apps: tuple[str, ...] = ("A",), runs: int = 8, name: str = "smp") -> list[str]:
    """name (app, r, i, amt)."""
    names = ", ".join(f"'{a}'" for a in apps)
    return [f"{name} AS MATERIALIZED (SELECT app, r, (g.tick-start_tick)::BIGINT AS i, coalesce(amt,0)::BIGINT AS amt FROM (SELECT app, r, start_tick, end_tick, unnest(range(start_tick, end_tick)) AS tick FROM pj WHERE r < {runs} AND app IN ({names})) g LEFT JOIN plog USING (tick))"]


PREPARE = [
    "f0 AS MATERIALIZED (SELECT app, r, i, amt/2.0::DOUBLE AS v FROM smp)",
    "ref AS MATERIALIZED (SELECT app, r, 2*i AS i, v FROM f0 UNION ALL SELECT app, r, 2*i+1, (v+nx)/2 FROM (SELECT app, r, i, v, lead(v) OVER (PARTITION BY app, r ORDER BY i) AS nx FROM f0) WHERE nx IS NOT NULL)",
    "sz AS (SELECT app, r, n, min(n) OVER (PARTITION BY app) AS m, n - min(n) OVER (PARTITION BY app) AS e FROM (SELECT app, r, count(*) AS n FROM ref GROUP BY 1,2))",
    # removed places are listed, where Spark tests each place
    "gone AS (SELECT app, r, (k*(CASE WHEN e>m THEN n ELSE m END))//e AS i FROM (SELECT app, r, n, m, e, unnest(range(e)) AS k FROM sz WHERE e>0))",
    "shr AS MATERIALIZED (SELECT app, r, row_number() OVER (PARTITION BY app, r ORDER BY i)-1 AS i, v FROM ref ANTI JOIN gone USING (app, r, i))",
    "av AS (SELECT app, sum(v)/count(*) AS mean FROM shr GROUP BY 1)",
    "bl AS (SELECT app, sum(v)/count(*) AS level, count(*) AS n_below FROM shr JOIN av USING (app) WHERE v < mean GROUP BY 1)",
    "cl AS MATERIALIZED (SELECT app, r, i, greatest(v - coalesce(level,0), 0.0) AS v FROM shr LEFT JOIN bl USING (app))",
]


CROP = [*PREPARE[:2], "mn AS (SELECT app, min(n) AS m FROM (SELECT app, r, count(*) AS n FROM ref GROUP BY 1,2) GROUP BY 1)", "cl AS MATERIALIZED (SELECT app, r, i, v FROM ref JOIN mn USING (app) WHERE i < m)"]

#: Outlier factors of ft (app, r, dur, vol): pairs of runs, where Spark meets cells.
LOF = [
    "sc AS (SELECT app, r, count(*) OVER w AS s, coalesce((dur-min(dur) OVER w)::DOUBLE/nullif(max(dur) OVER w-min(dur) OVER w,0),0) AS x, coalesce((vol-min(vol) OVER w)::DOUBLE/nullif(max(vol) OVER w-min(vol) OVER w,0),0) AS y FROM ft WINDOW w AS (PARTITION BY app))",
    "pr AS (SELECT a.app, a.r, z.r AS o, least(greatest(2, ceil(a.s/2)), 20, a.s-1) AS k, round(sqrt(pow(a.x-z.x,2)+pow(a.y-z.y,2)),9) AS d FROM sc a JOIN sc z ON a.app=z.app AND a.r<>z.r)",
    "kd AS (SELECT app, r, max(d) AS kd FROM (SELECT *, row_number() OVER (PARTITION BY app, r ORDER BY d, o) AS n FROM pr) WHERE n<=k GROUP BY 1,2)",
    "nr AS (SELECT pr.app, pr.r, o, d FROM pr JOIN kd USING (app, r) WHERE d<=kd)",
    "rm AS (SELECT nr.app, nr.r, round(avg(greatest(kd.kd, d)),9) AS m FROM nr JOIN kd ON nr.app=kd.app AND nr.o=kd.r GROUP BY 1,2)",
    "lf AS (SELECT nr.app, nr.r, round(avg(CASE WHEN z.m>0 THEN a.m/z.m WHEN a.m=0 THEN 1.0 ELSE 'inf'::DOUBLE END),6) AS lof FROM nr JOIN rm a ON nr.app=a.app AND nr.r=a.r JOIN rm z ON nr.app=z.app AND nr.o=z.r GROUP BY 1,2)",
    "lo AS (SELECT sc.app, sc.r, s, CASE WHEN s<3 THEN 1.0 ELSE coalesce(lof,1.0) END AS lof FROM sc LEFT JOIN lf USING (app, r))",
    "ot AS (SELECT app, r, lof, (s>=3 AND lof>round(avg(lof) OVER (PARTITION BY app),9) AND row_number() OVER (PARTITION BY app ORDER BY lof, r)>ceil(s*0.5))::BIGINT AS is_outlier FROM lo)",
]


def kept_chain(apps: tuple[str, ...], outliers: bool, runs: int) -> list[str]:
    """smp (app, r, i, amt): the runs that the outlier step keeps, or all of the first ones."""
    if not outliers:
        return cut_chain(apps, runs)
    return [*cut_chain(apps, runs, "raw"), "ft AS (SELECT app, r::BIGINT AS r, count(*) AS dur, sum(amt)::BIGINT AS vol FROM raw GROUP BY 1,2)", *LOF, "smp AS MATERIALIZED (SELECT raw.* FROM raw JOIN ot USING (app, r) WHERE is_outlier=0)"]


_ROW = "SELECT app, lag, xc, round(CASE WHEN (n*sxx-sx*sx)*(n*syy-sy*sy)>1e-9 THEN (n*sxy-sx*sy)/sqrt((n*sxx-sx*sx)*(n*syy-sy*sy)) ELSE 0 END,6)+0.0 AS rho, round(qa.sx/sy-1,6) AS err, matched, missed, \"false\" FROM qa JOIN xc USING (app) JOIN bm USING (app)"


def measured(method: str, apps: tuple[str, ...], scene: int = 1, *, runs: int = 10, outliers: bool = True, shift: int = 0, drift: int = 0, max_lag: int = 60, level: int = 2, without: str | None = None, columns: str = "", **grid) -> str:
    """The accuracy row of one method for each application, from the planted log on; ``without`` leaves a step of the preprocessing out."""
    plain = method == "miner_refine_only"
    clean = CROP if plain else PREPARE
    if without == "denoise":
        clean = [*PREPARE[:-1], "cl AS MATERIALIZED (SELECT app, r, i, v FROM shr)"]
    elif without == "shrink":
        clean = [*CROP[:-1], CROP[-1].replace("cl AS", "shr AS", 1), *PREPARE[-3:]]
    parts = [log_chain(scene, shift, drift), kept_chain(apps, outliers and not plain and without != "lof", runs), clean]
    if method == "mean":
        parts += [["sx AS MATERIALIZED (SELECT app, i, round(avg(v),6) AS x FROM cl GROUP BY 1,2)", "cx0 AS MATERIALIZED (SELECT app, 0 AS r, i, x AS v FROM sx)"], wave_chain("cx0"), bursts_chain(clean="cx0"), ["cr AS (SELECT DISTINCT app, c FROM bst)"]]
    else:
        parts += [wave_chain(level=level), bursts_chain(), POINTS, grid_chain(**grid), SIGNATURE, ["sx AS (SELECT app, i, sig AS x FROM sig)", "cr AS (SELECT DISTINCT app, alg.\"at\" AS c FROM alg)"]]
    base = "CASE q.app " + " ".join(f"WHEN '{a}' THEN {2 * P.BASE[a]}" for a in apps) + " END"
    measures = [
        "ty AS (SELECT app, 2*tick+k AS i, amt/2.0::DOUBLE AS y FROM tr, range(2) q(k))",
        "pa AS MATERIALIZED (SELECT coalesce(sx.app, ty.app) AS app, coalesce(sx.i, ty.i) AS i, coalesce(x,0.0) AS x, coalesce(y,0.0) AS y FROM sx FULL JOIN ty ON sx.app=ty.app AND sx.i=ty.i)",
        f"qa AS MATERIALIZED (SELECT q.app, greatest(count(*), {base}) AS n, sum(x) AS sx, sum(y) AS sy, sum(x*x) AS sxx, sum(y*y) AS syy, sum(x*y) AS sxy FROM pa q GROUP BY 1)",
        f"xc AS (SELECT a.app, l AS lag, round(sum(a.x*z.y)/any_value(sqrt(sxx*syy)),6) AS xc FROM pa a JOIN qa ON a.app=qa.app, range({-max_lag},{max_lag + 1}) q(l) JOIN pa z ON z.app=a.app AND z.i=a.i+l WHERE a.x<>0 AND z.y<>0 GROUP BY 1,2 QUALIFY row_number() OVER (PARTITION BY a.app ORDER BY xc DESC, abs(lag), lag)=1)",
        "tt AS (SELECT app, j, 2*off AS s, 2*(off+len) AS e FROM tb)",
        "hit AS (SELECT tt.app, j, c FROM tt JOIN cr ON tt.app=cr.app AND c>=s-10 AND c<e+10)",
        "bm AS (SELECT tt.app, (SELECT count(DISTINCT j) FROM hit h WHERE h.app=tt.app) AS matched, count(*)-(SELECT count(DISTINCT j) FROM hit h WHERE h.app=tt.app) AS missed, (SELECT count(*) FROM cr h WHERE h.app=tt.app)-(SELECT count(DISTINCT c) FROM hit h WHERE h.app=tt.app) AS \"false\" FROM tt GROUP BY tt.app)",
    ]
    if columns:
        return chain(*parts, truth_chain(apps), measures, select=f"SELECT {columns}, n_selected FROM ({_ROW}) JOIN cho USING (app)")
    return chain(*parts, truth_chain(apps), measures, select=f"SELECT '{method}' AS method, app, lag, xc, rho, err, matched, missed, \"false\" FROM ({_ROW})")


def swept(parameter: str, values, apps: tuple[str, ...], **how) -> str:
    """The miner's accuracy for each value of one parameter, every value from the log on."""
    each = []
    for x in values:
        k = {"gamma": 0.5, "kappa": 0.9, "level": 2} | {parameter: x}
        k["kappa" if parameter != "kappa" else "gamma"] = max(k["kappa"], k["gamma"]) if parameter != "kappa" else min(k["gamma"], k["kappa"])
        each.append(f"SELECT {float(x)}::DOUBLE AS value, * FROM ({measured('miner', apps, columns='app, xc, rho, matched', **k, **how)})")
    return " UNION ALL ".join(each)


def wave_chain(source: str = "cl", family: str = "dmey", level: int = 2, name: str = "wav") -> list[str]:
    """name (app, r, i, wave): analysis and synthesis by joins with the taps, level by level."""
    first, h = taps(family)
    pad, _ = _layout(1, len(h), level)
    t = _values([(first + k, x) for k, x in enumerate(h)])
    out = [
        f"{name}_t AS (SELECT t::BIGINT AS t, h::DOUBLE AS h FROM {t} q(t, h))",
        f"{name}_n AS (SELECT app, r, count(*) AS n FROM {source} GROUP BY 1,2)",
        f"{name}_m AS (SELECT app, r, n, m, ((m % (2*n)) + 2*n) % (2*n) AS q FROM (SELECT app, r, n, unnest(range(-{pad}, n+{pad})) AS m FROM {name}_n))",
        f"{name}_a0 AS MATERIALIZED (SELECT p.app, p.r, n, m, v AS x FROM {name}_m p JOIN {source} s ON p.app=s.app AND p.r=s.r AND s.i=least(q, 2*n-1-q))",
    ]
    for k in range(level):
        out.append(f"{name}_a{k + 1} AS MATERIALIZED (SELECT app, r, n, (m-t)//2 AS m, sum(x*h) AS x FROM {name}_a{k}, {name}_t WHERE (m-t)%2=0 GROUP BY 1,2,3,4)")
    last = f"{name}_a{level}"
    for k in range(level):
        out.append(f"{name}_s{k} AS MATERIALIZED (SELECT app, r, n, 2*m+t AS m, sum(x*h) AS x FROM {last}, {name}_t GROUP BY 1,2,3,4)")
        last = f"{name}_s{k}"
    out.append(f"{name} AS MATERIALIZED (SELECT app, r, m::BIGINT AS i, round(x,6)+0.0 AS wave FROM {last} WHERE m>=0 AND m<n)")
    return out


def bursts_chain(min_crest: float = 1.0, wave: str = "wav", clean: str = "cl") -> list[str]:
    """rn (runs of equal values), bst (app, r, b, s, e, c, height), off (burst values by place from the crest)."""
    return [
        f"big AS (SELECT app, r, 1e-9*max(abs(wave)) AS tiny FROM {wave} GROUP BY 1,2)",
        f"wz AS (SELECT app, r, i, CASE WHEN abs(wave)<tiny THEN 0.0 ELSE wave END AS wave FROM {wave} JOIN big USING (app, r))",
        "wr AS (SELECT *, sum(nw) OVER (PARTITION BY app, r ORDER BY i) AS g FROM (SELECT *, CASE WHEN lag(wave) OVER (PARTITION BY app, r ORDER BY i) IS DISTINCT FROM wave THEN 1 ELSE 0 END AS nw FROM wz))",
        "rn AS MATERIALIZED (SELECT *, lag(x) OVER (PARTITION BY app, r ORDER BY g) AS p, lead(x) OVER (PARTITION BY app, r ORDER BY g) AS n FROM (SELECT app, r, g, min(i) AS s, max(i) AS e, min(wave) AS x FROM wr GROUP BY 1,2,3))",
        "lv AS (SELECT app, r, round(avg(x),6) AS lev FROM rn WHERE x>p AND x>n GROUP BY 1,2)",
        "cut AS (SELECT app, r, (s+e)//2 AS i FROM rn JOIN lv USING (app, r) WHERE x<p AND x<n AND x<lev UNION SELECT app, r, unnest([s,e]) FROM rn JOIN lv USING (app, r) WHERE x=0 AND e>s AND lev>0 UNION SELECT app, r, 0 FROM lv UNION SELECT app, r, max(e)+1 FROM rn JOIN lv USING (app, r) GROUP BY 1,2)",
        "seg AS (SELECT * FROM (SELECT app, r, i AS s, lead(i) OVER (PARTITION BY app, r ORDER BY i) AS e FROM cut) WHERE e IS NOT NULL AND e>s)",
        "top AS (SELECT w.app, w.r, s, e, arg_max(i, (wave, -i)) AS c, max(wave) AS height FROM wz w JOIN seg ON w.app=seg.app AND w.r=seg.r AND i>=s AND i<e GROUP BY 1,2,3,4)",
        f"bst AS MATERIALIZED (SELECT app, r, row_number() OVER (PARTITION BY app, r ORDER BY s)-1 AS b, s, e, c, height FROM top JOIN lv USING (app, r) WHERE height >= {min_crest}*lev)",
        f"bof AS MATERIALIZED (SELECT q.app, q.r, b, q.i-c AS o, v AS x FROM {clean} q JOIN bst ON q.app=bst.app AND q.r=bst.r AND q.i>=s AND q.i<e)",
    ]


def reference(which: str = "average") -> list[str]:
    """rf (app, o, v): the mean of all bursts, or the values of one of them."""
    if which == "average":
        return REFERENCE
    order = "r, b" if which == "first" else "height DESC, r, b"
    return [f"rk AS (SELECT app, r, b FROM bst QUALIFY row_number() OVER (PARTITION BY app ORDER BY {order})=1)", "rf AS MATERIALIZED (SELECT app, o, round(x,6) AS v FROM bof JOIN rk USING (app, r, b))"]


REFERENCE = ["rf AS MATERIALIZED (SELECT app, o, round(sum(x)/(SELECT count(*) FROM bst b WHERE b.app=bof.app),6) AS v FROM bof GROUP BY 1,2)"]

UNION_POINTS = [
    *REFERENCE,
    "pt AS MATERIALIZED (SELECT app, r, b, t, round(coalesce(CASE WHEN var_pop(y)>1e-12 AND var_pop(v)>1e-12 THEN corr(y, v) END, 0),6)+0.0 AS c FROM "
    "(SELECT g.app, g.r, g.b, g.t, v, coalesce(bof.x, 0.0) AS y FROM (SELECT bst.app, r, b, c AS t, rf.o, v FROM bst JOIN rf USING (app)) g LEFT JOIN bof ON g.app=bof.app AND g.r=bof.r AND g.b=bof.b AND g.o=bof.o) GROUP BY 1,2,3,4)",
]

#: Both series at 64 even places, by linear interpolation.
POINTS = [
    *REFERENCE,
    "rz AS (SELECT app, min(o) AS lo, count(*) AS n FROM rf GROUP BY 1)",
    "ry AS MATERIALIZED (SELECT q.app, k, a.v + (p - floor(p))*(z.v - a.v) AS y FROM (SELECT app, lo, n, k, k*(n-1)/63.0::DOUBLE AS p FROM rz, range(64) t(k)) q JOIN rf a ON a.app=q.app AND a.o=q.lo+floor(p)::BIGINT JOIN rf z ON z.app=q.app AND z.o=q.lo+least(floor(p)::BIGINT+1, n-1))",
    "bx AS MATERIALIZED (SELECT q.app, q.r, q.b, q.c, k, a.x + (p - floor(p))*(z.x - a.x) AS x FROM (SELECT app, r, b, s, e, c, k, k*(e-s-1)/63.0::DOUBLE AS p FROM bst, range(64) t(k)) q JOIN bof a ON a.app=q.app AND a.r=q.r AND a.b=q.b AND a.o=s-q.c+floor(p)::BIGINT JOIN bof z ON z.app=q.app AND z.r=q.r AND z.b=q.b AND z.o=s-q.c+least(floor(p)::BIGINT+1, e-s-1))",
    "pt AS MATERIALIZED (SELECT bx.app, r, b, c AS t, round(CASE WHEN stddev_pop(x)>1e-9 AND stddev_pop(y)>1e-9 THEN corr(x, y) ELSE 0 END,6)+0.0 AS c FROM bx JOIN ry ON bx.app=ry.app AND bx.k=ry.k GROUP BY 1,2,3,4)",
]


def grid_chain(
    gamma: float = 0.5, kappa: float = 0.9, n_w: int = 5, n_h: int = 5, overlap: str = "greedy", density: str = "samples", shape: int = 8, rule: str | None = "nearest", peers: str = "all", single: tuple[float, float] | None = None
) -> list[str]:
    """cf (grids), cel (points in cells), un (units), dn (dense), nbh (members), tak (taken centres), mem (assigned), vot (votes), cho (chosen grid)."""
    touch = lambda a, z: f"abs({a}.ix-{z}.ix)<=1 AND abs({a}.iy-{z}.iy)<=1" if shape == 8 else f"abs({a}.ix-{z}.ix)+abs({a}.iy-{z}.iy)<=1"
    out = [
        "gp AS (SELECT app, e-s AS dur, c-lag(c) OVER (PARTITION BY app, r ORDER BY b) AS gap FROM bst)",
        "mg AS (SELECT app, least(avg(dur), coalesce(avg(gap),avg(dur))) AS lo, greatest(avg(dur), coalesce(avg(gap),avg(dur))) AS hi FROM gp GROUP BY 1)",
        f"cf AS MATERIALIZED (SELECT * FROM (SELECT app, cfg::BIGINT AS cfg, round(lo+(hi-lo)*(cfg//{n_h})/{max(1, n_w - 1)},6) AS w, round(0.05::DOUBLE+(0.25::DOUBLE-0.05::DOUBLE)*(cfg%{n_h})/{max(1, n_h - 1)},6) AS h FROM mg, range({n_w * n_h}) q(cfg)))" if not single else f"cf AS MATERIALIZED (SELECT DISTINCT app, 0::BIGINT AS cfg, {single[0]}::DOUBLE AS w, {single[1]}::DOUBLE AS h FROM bst)",
        "cel AS MATERIALIZED (SELECT app, cfg, w, h, r, b, t, c, floor(round(t/w,9))::BIGINT AS ix, least(floor(round((c+1)/h,9))::BIGINT, ceil(round(2/h,9))::BIGINT-1) AS iy FROM pt JOIN cf USING (app))",
        "un AS MATERIALIZED (SELECT app, cfg, ix, iy, count(DISTINCT r) AS n_samples, count(*) AS n_points FROM cel GROUP BY 1,2,3,4)",
        "ss AS (SELECT app, count(DISTINCT r) AS s FROM smp GROUP BY 1)",
        f"dn AS MATERIALIZED (SELECT un.* FROM un JOIN ss USING (app) WHERE n_{density} >= ceil(round({gamma}::DOUBLE*s,9)))",
        f"nbh AS MATERIALIZED (SELECT * FROM (SELECT *, max(dk) OVER (PARTITION BY app, cfg, cx, cy) AS ns FROM (SELECT d.app, d.cfg, d.ix AS cx, d.iy AS cy, d.n_samples AS us, d.n_points AS up, p.w, p.h, p.r, p.b, p.t, p.c, dense_rank() OVER (PARTITION BY d.app, d.cfg, d.ix, d.iy ORDER BY p.r) AS dk FROM dn d JOIN cel p ON d.app=p.app AND d.cfg=p.cfg AND {touch('d', 'p')})) JOIN ss USING (app) WHERE ns >= ceil(round({kappa}::DOUBLE*s,9)))",
        "cen AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY app, cfg ORDER BY ns DESC, us DESC, up DESC, cx, cy) AS k FROM (SELECT DISTINCT app, cfg, cx, cy, ns, us, up FROM nbh))",
    ]
    if overlap == "keep":
        out.append("tak AS MATERIALIZED (SELECT app, cfg, cx, cy, k AS nb FROM cen)")
    elif overlap == "local_max":
        out.append("tak AS MATERIALIZED (SELECT app, cfg, cx, cy, row_number() OVER (PARTITION BY app, cfg ORDER BY k) AS nb FROM cen a WHERE NOT EXISTS (SELECT 1 FROM cen z WHERE z.app=a.app AND z.cfg=a.cfg AND abs(z.cx-a.cx)<=1 AND abs(z.cy-a.cy)<=1 AND z.k<a.k))")
    else:
        out += [
            "grd AS (SELECT app, cfg, 0::BIGINT AS k, []::STRUCT(cx BIGINT, cy BIGINT, nb BIGINT)[] AS acc FROM (SELECT DISTINCT app, cfg FROM cen) UNION ALL SELECT g.app, g.cfg, g.k+1, CASE WHEN len(list_filter(g.acc, lambda a: abs(a.cx-c.cx)<=1 AND abs(a.cy-c.cy)<=1))>0 THEN g.acc ELSE list_append(g.acc, {'cx': c.cx, 'cy': c.cy, 'nb': len(g.acc)+1}) END FROM grd g JOIN cen c ON c.app=g.app AND c.cfg=g.cfg AND c.k=g.k+1)",
            "tak AS MATERIALIZED (SELECT app, cfg, a.cx AS cx, a.cy AS cy, a.nb AS nb FROM (SELECT app, cfg, unnest(acc) AS a FROM (SELECT app, cfg, arg_max(acc, k) AS acc FROM grd GROUP BY 1,2)))",
        ]
    # a point that several neighbourhoods see goes to the nearest centre, unless all are kept
    nearest = "" if overlap == "keep" else " QUALIFY row_number() OVER (PARTITION BY n.app, n.cfg, n.r, n.b ORDER BY round(pow(n.t/n.w-n.cx-0.5,2)+pow((n.c+1)/n.h-n.cy-0.5,2),6), t.nb)=1"
    mine = "a.r=z.r" if peers == "other_samples" else "a.r=z.r AND a.b=z.b"
    sel = "(row_number() OVER (PARTITION BY app, cfg, nb, r ORDER BY dist, b)=1)::BIGINT" if rule else "1::BIGINT"
    out += [
        f"mm0 AS (SELECT n.app, n.cfg, n.w, n.h, t.nb, n.cx, n.cy, n.r, n.b, n.t, n.c, n.s FROM nbh n JOIN tak t ON n.app=t.app AND n.cfg=t.cfg AND n.cx=t.cx AND n.cy=t.cy{nearest})",
        f"mem AS MATERIALIZED (SELECT mm0.* FROM mm0 JOIN (SELECT app, cfg, nb FROM mm0 GROUP BY 1,2,3 HAVING count(DISTINCT r) >= ceil(round({kappa}::DOUBLE*min(s),9))) USING (app, cfg, nb))",
        f"dst AS (SELECT a.app, a.cfg, a.w, a.h, a.nb, a.r, a.b, a.t, a.c, round(sum(CASE WHEN {mine} THEN 0 ELSE sqrt(pow((a.t-z.t)/a.w,2)+pow((a.c-z.c)/a.h,2)) END),6)+0.0 AS dist FROM mem a JOIN mem z ON a.app=z.app AND a.cfg=z.cfg AND a.nb=z.nb GROUP BY ALL)",
        f"vot AS MATERIALIZED (SELECT *, {sel} AS sel FROM dst)",
        "cho AS (SELECT app, cfg, n_selected FROM (SELECT app, cfg, w, h, sum(sel)::BIGINT AS n_selected FROM vot GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY app ORDER BY n_selected DESC, w, h, cfg)=1)",
    ]
    return out


SIGNATURE = [
    "slc AS (SELECT vot.app, nb, r, b, t FROM vot JOIN cho USING (app, cfg) WHERE sel=1)",
    "alg AS (SELECT app, nb, floor(avg(t)+0.5)::BIGINT AS at, count(*) AS n FROM slc GROUP BY 1,2)",
    "gen AS (SELECT app, i, max(x) AS sig FROM (SELECT s.app, a.nb, a.at+o AS i, sum(x)/a.n AS x FROM slc s JOIN alg a ON s.app=a.app AND s.nb=a.nb JOIN bof q ON q.app=s.app AND q.r=s.r AND q.b=s.b GROUP BY s.app, a.nb, a.at+o, a.n) GROUP BY 1,2)",
    "sig AS (SELECT gen.app, i::BIGINT AS i, round(sig,6) AS sig FROM gen JOIN (SELECT app, max(i)+1 AS n FROM cl GROUP BY 1) USING (app) WHERE i>=0 AND i<n)",
]


def chain(*parts: list[str], select: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(x for p in parts for x in p) + "\n" + select
