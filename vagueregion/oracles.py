"""The registered queries in DuckDB SQL, built from common table expressions."""

from __future__ import annotations

_D2 = "(p.x-q.x)*(p.x-q.x)+(p.y-q.y)*(p.y-q.y)"


def _diamond(source: str, period: int, stretch: int = 1, more: str = "") -> str:
    dx = f"CASE q WHEN 0 THEN {period}-f WHEN 1 THEN -f WHEN 2 THEN f-{period} ELSE f END"
    dy = f"CASE q WHEN 0 THEN f WHEN 1 THEN {period}-f WHEN 2 THEN -f ELSE f-{period} END"
    at = lambda d: f"CAST(floor(CAST(({d})*rad AS DOUBLE)/CAST({period} AS DOUBLE)) AS BIGINT)"
    return f"""SELECT region_id, sample_id, {at(dx)} AS x, {at(dy)}*{stretch} AS y{more} FROM (
      SELECT *, 4*s-q*{period} AS f FROM (SELECT *, CAST(floor(4*s/CAST({period} AS DOUBLE)) AS BIGINT) AS q FROM ({source})))"""


_SECOND = "CAST(hour(ts)*3600+minute(ts)*60+second(ts) AS BIGINT)"
_FAR = "(event_type='error' AND event_id%10=0)"
_SPREAD = "CAST(floor(CAST({k}*15000 AS DOUBLE)/CAST((SELECT count(*) FROM {t}) AS DOUBLE)) AS BIGINT)"

POINTS = {
    "blob": "SELECT CAST(label AS BIGINT) AS region_id, vec_id AS sample_id, CAST(floor(CAST(embedding[1] AS DOUBLE)*10000) AS BIGINT) AS x, CAST(floor(CAST(embedding[2] AS DOUBLE)*10000) AS BIGINT) AS y FROM embeddings",
    "ring": _diamond(f"SELECT user_id AS region_id, event_id AS sample_id, {_SECOND} AS s, 20000+CAST(floor(value*100) AS BIGINT) AS rad FROM events", 86400),
    "ring_out": _diamond(f"SELECT user_id AS region_id, event_id AS sample_id, {_SECOND} AS s, (20000+CAST(floor(value*100) AS BIGINT))*(CASE WHEN {_FAR} THEN 4 ELSE 1 END) AS rad, {_FAR} AS is_outlier FROM events", 86400, 1, ", is_outlier"),
    "coast": _diamond(f"SELECT dense_rank() OVER (ORDER BY event_type) AS region_id, event_id AS sample_id, CAST(floor(CAST({_SECOND}*{_SECOND} AS DOUBLE)/86400.0::DOUBLE) AS BIGINT) AS s, 30000+CAST(floor(value*10) AS BIGINT) AS rad FROM events", 86400),
    "lake": _diamond("SELECT o_custkey%50 AS region_id, o_orderkey AS sample_id, CAST(dayofyear(o_orderdate)-1 AS BIGINT) AS s, 20000+CAST(floor(o_totalprice/100) AS BIGINT) AS rad FROM orders", 366, 3),
    "scatter": f"SELECT CAST(c_nationkey AS BIGINT) AS region_id, c_custkey AS sample_id, {_SPREAD.format(k='c_custkey', t='customer')} AS x, CAST(floor(c_acctbal) AS BIGINT) AS y FROM customer",
    "tiny": f"SELECT CAST(s_nationkey%5 AS BIGINT) AS region_id, s_suppkey AS sample_id, {_SPREAD.format(k='s_suppkey', t='supplier')} AS x, CAST(floor(s_acctbal) AS BIGINT) AS y FROM supplier",
    "grid": "SELECT CAST(ascii(l_returnflag) AS BIGINT) AS region_id, CAST(l_quantity AS BIGINT)*1000+CAST(floor(l_extendedprice/1000) AS BIGINT) AS sample_id, CAST(l_quantity AS BIGINT) AS x, CAST(floor(l_extendedprice/1000) AS BIGINT) AS y FROM lineitem",
    "lattice": "SELECT dense_rank() OVER (ORDER BY p_brand) AS region_id, p_partkey AS sample_id, CAST(p_size*20 AS BIGINT) AS x, CAST(floor((p_retailprice-900)*10) AS BIGINT) AS y FROM part",
    "text": "SELECT CASE lang WHEN 'de' THEN 1 WHEN 'en' THEN 2 WHEN 'es' THEN 3 ELSE 4 END::BIGINT AS region_id, d.doc_id AS sample_id, (d.doc_id*7919)%10007 AS x, (d.doc_id*104729)%10009 AS y, CAST(quality AS DOUBLE) AS trust FROM documents d LEFT JOIN (SELECT doc_id, any_value(quality) AS quality FROM labels GROUP BY doc_id) l ON d.doc_id=l.doc_id WHERE regexp_matches(lower(text), '(^|[ \n])(the|der|la|le|los)([ \n]|$)') AND lang IS NOT NULL",
}


def with_(*parts: tuple[str, str], final: str) -> str:
    return "WITH " + ",\n".join(f"{n} AS ({q})" for n, q in parts) + "\n" + final


def samples(kind: str, where: str = "") -> tuple[str, str]:
    """CTE s: deduplicated samples."""
    cond = f" WHERE {where}" if where else ""
    return ("s", f"SELECT region_id, min(sample_id) AS sample_id, x, y, count(*) AS mult FROM ({POINTS[kind]}){cond} GROUP BY region_id, x, y")


COMPLETE = ("g", f"SELECT p.region_id, p.sample_id AS a, q.sample_id AS b, {_D2} AS w FROM s p JOIN s q ON p.region_id=q.region_id AND p.sample_id<q.sample_id")
GABRIEL = ("g", f"SELECT p.region_id, p.sample_id AS a, q.sample_id AS b, {_D2} AS w FROM s p JOIN s q ON p.region_id=q.region_id AND p.sample_id<q.sample_id WHERE NOT EXISTS (SELECT 1 FROM s r WHERE r.region_id=p.region_id AND (p.x-r.x)*(q.x-r.x)+(p.y-r.y)*(q.y-r.y)<0)")


def closure(edges: str = "g", weight: str = "w", rounds: int = 7, combine: str = "p.d+q.d", name: str = "d") -> list[tuple[str, str]]:
    """CTEs ending in ``name``: all-pairs distances (region_id, u, v, d) by repeated squaring."""
    out = [(f"{name}0", f"SELECT region_id, a AS u, b AS v, {weight} AS d FROM {edges} UNION ALL SELECT region_id, b, a, {weight} FROM {edges}")]
    for k in range(rounds):
        last = f"{name}{k + 1}" if k < rounds - 1 else name
        out.append((last, f"SELECT region_id, u, v, min(d) AS d FROM (SELECT * FROM {name}{k} UNION ALL SELECT p.region_id, p.u, q.v, {combine} FROM {name}{k} p JOIN {name}{k} q ON p.region_id=q.region_id AND p.v=q.u WHERE p.u<>q.v) GROUP BY region_id, u, v"))
    return out


SPG = ("e", "SELECT g.* FROM g JOIN d ON g.region_id=d.region_id AND g.a=d.u AND g.b=d.v WHERE g.w<=d.d")
STRICT = ("e", "SELECT g.* FROM g WHERE NOT EXISTS (SELECT 1 FROM d x JOIN d y ON x.region_id=y.region_id AND x.v=y.u WHERE x.region_id=g.region_id AND x.u=g.a AND y.v=g.b AND x.v<>g.a AND x.v<>g.b AND x.d+y.d<=g.w)")


def spg(kind: str, where: str = "", strict: bool = False, rounds: int = 7) -> list[tuple[str, str]]:
    """CTEs ending in e: shortest-path edges of a workload."""
    return [samples(kind, where), GABRIEL, *closure(rounds=rounds), STRICT if strict else SPG]


def dynamic_mean(source: str, tau: float, value: str = "sqrt(CAST(w AS DOUBLE))", order: str = "a, b", name: str = "f") -> list[tuple[str, str]]:
    w = f"(PARTITION BY region_id ORDER BY v_, {order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)"
    return [
        (f"{name}1", f"SELECT *, count(*) OVER {w} AS k_, sum(v_) OVER {w} AS s_ FROM (SELECT *, {value} AS v_ FROM {source})"),
        (f"{name}2", f"SELECT region_id, max(k_) AS n_ FROM {name}1 WHERE v_*k_<={tau}*s_ GROUP BY region_id"),
        (name, f"SELECT x.* EXCLUDE (v_, k_, s_) FROM {name}1 x JOIN {name}2 y ON x.region_id=y.region_id WHERE k_<=n_"),
    ]


def strip(source: str, rounds: int, name: str = "c") -> list[tuple[str, str]]:
    """CTEs ending in ``name``: the 2-core after enough rounds."""
    out, last = [], source
    for k in range(rounds):
        own = f"{name}{k}" if k < rounds - 1 else name
        ends = f"(SELECT region_id, v FROM (SELECT region_id, a AS v FROM {last} UNION ALL SELECT region_id, b FROM {last}) GROUP BY region_id, v HAVING count(*)=1)"
        out.append((own, f"SELECT * FROM {last} t WHERE NOT EXISTS (SELECT 1 FROM {ends} o WHERE o.region_id=t.region_id AND (o.v=t.a OR o.v=t.b))"))
        last = own
    return out


_KEY = 10_000_000


def faces(source: str, rounds: int = 9) -> list[tuple[str, str]]:
    """CTEs h (half-edges with next), t (with face), fa (face areas)."""
    w = "(PARTITION BY region_id, tail ORDER BY atan2(CAST(hy-ty AS DOUBLE), CAST(hx-tx AS DOUBLE)))"
    whole = "(PARTITION BY region_id, tail ORDER BY atan2(CAST(hy-ty AS DOUBLE), CAST(hx-tx AS DOUBLE)) ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
    out = [
        ("h0", f"SELECT e.region_id, a AS tail, b AS head, p.x AS tx, p.y AS ty, q.x AS hx, q.y AS hy FROM {source} e JOIN s p ON p.region_id=e.region_id AND p.sample_id=a JOIN s q ON q.region_id=e.region_id AND q.sample_id=b UNION ALL SELECT e.region_id, b, a, q.x, q.y, p.x, p.y FROM {source} e JOIN s p ON p.region_id=e.region_id AND p.sample_id=a JOIN s q ON q.region_id=e.region_id AND q.sample_id=b"),
        ("h1", f"SELECT *, coalesce(lag(head) OVER {w}, last_value(head) OVER {whole}) AS before FROM h0"),
        ("h", f"SELECT x.*, x.tail*{_KEY}+x.head AS he, x.head*{_KEY}+y.before AS nxt FROM h0 x JOIN h1 y ON x.region_id=y.region_id AND x.head=y.tail AND x.tail=y.head"),
        ("j0", "SELECT region_id, he, least(he, nxt) AS label, nxt AS jump FROM h"),
    ]
    for k in range(rounds):
        out.append((f"j{k + 1}", f"SELECT p.region_id, p.he, least(p.label, q.label) AS label, q.jump FROM j{k} p JOIN j{k} q ON p.region_id=q.region_id AND p.jump=q.he"))
    out += [
        ("t", f"SELECT h.*, j{rounds}.label AS face FROM h JOIN j{rounds} ON h.region_id=j{rounds}.region_id AND h.he=j{rounds}.he"),
        ("fa", "SELECT region_id, face, count(*) AS size, CAST(sum(tx*hy-hx*ty) AS BIGINT) AS area2 FROM t GROUP BY region_id, face"),
    ]
    return out


BOX = "SELECT region_id, min(x) AS minx, max(x) AS maxx, min(y) AS miny, max(y) AS maxy, CAST(floor((min(x)+max(x))/2.0::DOUBLE) AS BIGINT) AS cx, CAST(floor((min(y)+max(y))/2.0::DOUBLE) AS BIGINT) AS cy FROM s GROUP BY region_id"
CROSS = f"SELECT region_id, CAST(0 AS BIGINT) AS obs_id, minx AS x1, cy AS y1, maxx AS x2, cy AS y2 FROM ({BOX}) UNION ALL SELECT region_id, 1, cx, miny, cx, maxy FROM ({BOX})"


def fixed(segments: list[tuple[int, int, int, int]]) -> str:
    rows = ", ".join(f"({k},{a},{b},{c},{d})" for k, (a, b, c, d) in enumerate(segments))
    return f"SELECT region_id, CAST(o.k AS BIGINT) AS obs_id, CAST(o.x1 AS BIGINT) AS x1, CAST(o.y1 AS BIGINT) AS y1, CAST(o.x2 AS BIGINT) AS x2, CAST(o.y2 AS BIGINT) AS y2 FROM (SELECT DISTINCT region_id FROM s), (VALUES {rows}) o(k,x1,y1,x2,y2)"


def diamond(r: int) -> list[tuple[int, int, int, int]]:
    c = [(r, 0), (0, r), (-r, 0), (0, -r)]
    return [(*c[k], *c[(k + 1) % 4]) for k in range(4)]


RING_OBSTACLES = fixed([*diamond(19000), (-60000, 0, 60000, 0)])
SHORE = fixed([*diamond(29000), *diamond(36000)])
CHAIN = f"""SELECT region_id, CAST(row_number() OVER (PARTITION BY region_id ORDER BY sample_id)-1 AS BIGINT) AS obs_id, x+37 AS x1, y+53 AS y1, x2+37 AS x2, y2+53 AS y2 FROM (
  SELECT *, lead(x) OVER (PARTITION BY region_id ORDER BY sample_id) AS x2, lead(y) OVER (PARTITION BY region_id ORDER BY sample_id) AS y2 FROM (
    SELECT *, row_number() OVER (PARTITION BY region_id ORDER BY sample_id)-1 AS r, count(*) OVER (PARTITION BY region_id) AS n FROM ({POINTS['tiny']})) WHERE r%CAST(ceil(n/13.0) AS BIGINT)=0) WHERE x2 IS NOT NULL"""


def sign(a: str, b: str, c: str) -> str:
    """Orientation of point c against a->b; points are (x, y) pairs of expressions."""
    (ax, ay), (bx, by), (cx, cy) = ([v.strip() for v in p.split(";")] for p in (a, b, c))
    return f"sign((({bx})-({ax}))*(({cy})-({ay}))-(({by})-({ay}))*(({cx})-({ax})))"


def crosses(a: str, b: str, o: str = "o") -> str:
    c, d = f"{o}.x1;{o}.y1", f"{o}.x2;{o}.y2"
    return f"({sign(a, b, c)}*{sign(a, b, d)}<0 AND {sign(c, d, a)}*{sign(c, d, b)}<0)"


def soft(kappa: float) -> list[tuple[str, str]]:
    """CTEs over s and o (free-ended obstacles) ending in sd: a, b, cost; paths bend at up to three obstacle ends."""
    count = lambda t, k: f"(SELECT count(*) FROM o WHERE o.region_id={t}.region_id AND {crosses('p.x;p.y', 'q.x;q.y')})".replace("o.region_id=" + t, "o.region_id=p")  # noqa: E731, ARG005
    through = f"NOT EXISTS (SELECT 1 FROM n v WHERE v.region_id=p.region_id AND {sign('p.x;p.y', 'q.x;q.y', 'v.x;v.y')}=0 AND (p.x-v.x)*(q.x-v.x)+(p.y-v.y)*(q.y-v.y)<0)"
    leg = lambda p, q, extra: f"SELECT p.region_id, p.i AS u, q.i AS v, sqrt(CAST({_D2} AS DOUBLE)) AS len, {count('p', '')} AS k FROM {p} p JOIN {q} q ON p.region_id=q.region_id WHERE {extra}"
    return [
        ("n", "SELECT DISTINCT region_id, x1 AS x, y1 AS y, obs_id*2 AS i FROM o UNION ALL SELECT DISTINCT region_id, x2, y2, obs_id*2+1 FROM o"),
        ("si", "SELECT region_id, sample_id AS i, x, y FROM s"),
        ("l0", leg("si", "si", "p.i<q.i")),
        ("l1", leg("si", "n", through)),
        ("l2", leg("n", "n", "p.i<>q.i AND " + through)),
        ("p1", "SELECT region_id, u, v, len, k FROM l1"),
        ("p2", "SELECT a.region_id, a.u, b.v, min(a.len+b.len) AS len, a.k+b.k AS k FROM p1 a JOIN l2 b ON a.region_id=b.region_id AND a.v=b.u GROUP BY a.region_id, a.u, b.v, a.k+b.k"),
        ("p3", "SELECT a.region_id, a.u, b.v, min(a.len+b.len) AS len, a.k+b.k AS k FROM p2 a JOIN l2 b ON a.region_id=b.region_id AND a.v=b.u GROUP BY a.region_id, a.u, b.v, a.k+b.k"),
        ("pa", "SELECT * FROM p1 UNION ALL SELECT * FROM p2 UNION ALL SELECT * FROM p3"),
        ("sd", f"SELECT region_id, a, b, min(cost) AS cost, min(add_) AS add_ FROM (SELECT region_id, u AS a, v AS b, len*len+{kappa}*k AS cost, len+{kappa}*k AS add_ FROM l0 UNION ALL SELECT x.region_id, x.u, y.u, min((x.len+y.len)*(x.len+y.len)+{kappa}*(x.k+y.k)), min(x.len+y.len+{kappa}*(x.k+y.k)) FROM pa x JOIN l1 y ON x.region_id=y.region_id AND x.v=y.v WHERE x.u<y.u GROUP BY x.region_id, x.u, y.u) GROUP BY region_id, a, b"),
    ]


def inside(points: str, boundary: str, name: str = "m") -> tuple[str, str]:
    """Points with inside and dist against directed boundary segments."""
    c = "((b.x2-b.x1)*(p.y-b.y1)-(p.x-b.x1)*(b.y2-b.y1))"
    u = "greatest(0.0::DOUBLE, least(1.0::DOUBLE, ((p.x-b.x1)*CAST(b.x2-b.x1 AS DOUBLE)+(p.y-b.y1)*CAST(b.y2-b.y1 AS DOUBLE))/greatest(CAST(b.x2-b.x1 AS DOUBLE)*CAST(b.x2-b.x1 AS DOUBLE)+CAST(b.y2-b.y1 AS DOUBLE)*CAST(b.y2-b.y1 AS DOUBLE), 1e-300)))"
    ex, ey = f"(p.x-b.x1-{u}*CAST(b.x2-b.x1 AS DOUBLE))", f"(p.y-b.y1-{u}*CAST(b.y2-b.y1 AS DOUBLE))"
    return (name, f"SELECT region_id, point_id, x, y, odd AS inside, CASE WHEN odd THEN 0.0::DOUBLE ELSE rim END AS dist FROM (SELECT p.region_id, p.point_id, p.x, p.y, sum(CASE WHEN (b.y1>p.y)<>(b.y2>p.y) AND {c}<>0 AND ({c}>0)=(b.y2>b.y1) THEN 1 ELSE 0 END)%2=1 AS odd, min(sqrt({ex}*{ex}+{ey}*{ey})) AS rim FROM {points} p JOIN {boundary} b ON p.region_id=b.region_id GROUP BY p.region_id, p.point_id, p.x, p.y)")


BOUNDARY = ("bd", f"SELECT t.region_id, t.tail, t.head, t.tx AS x1, t.ty AS y1, t.hx AS x2, t.hy AS y2 FROM t JOIN kf ON kf.region_id=t.region_id AND kf.face=t.face WHERE NOT EXISTS (SELECT 1 FROM t o JOIN kf k2 ON k2.region_id=o.region_id AND k2.face=o.face WHERE o.region_id=t.region_id AND o.he=t.head*{_KEY}+t.tail)")
