"""DuckDB texts of the fixtures and methods, composed from named parts; used as oracles only."""

from __future__ import annotations

#: (name, body) in order; a part may use those before it.
_FIELD = """
SELECT s.area_id, s.tree_id, (s.grp % 8) * 14000 + s.slot * 3200 AS x, (s.grp // 8) * 14000 + (s.slot % 2) * 1200 AS y,
       s.bal % 12000 + 12000 AS height, (s.bal % 12000 + 12000) / 60.0 AS dbh, r_name AS region, s.grp FROM (
  SELECT *, rk // 3 AS grp, rk % 3 AS slot FROM (
    SELECT (s_nationkey % 14)::INTEGER AS area_id, s_nationkey, s_suppkey::BIGINT AS tree_id, floor(abs(s_acctbal) * 100 + 0.5)::BIGINT AS bal,
           row_number() OVER (PARTITION BY s_nationkey % 14 ORDER BY s_suppkey) - 1 AS rk FROM supplier)) s
LEFT JOIN nation ON s.s_nationkey = n_nationkey LEFT JOIN region ON n_regionkey = r_regionkey"""


def forest(shape: str = "cone", min_z: int = 500) -> str:
    radius = "CASE WHEN u < 2000 THEN 200 ELSE 300 + 1700 * (10006 - u) // 8006 END" if shape == "cone" else "200 + 1800 * u // 10006"
    return f"""
SELECT area_id, pid, x, y, z, tree_id, grp FROM (
  SELECT f.area_id, pid, f.x + dx * rad // 1000 AS x, f.y + dy * rad // 1000 AS y, 300 + u * (f.height - 300) // 10006 AS z, f.tree_id, f.grp FROM (
    SELECT *, {radius} AS rad FROM (
      SELECT l_suppkey::BIGINT AS sk, l_orderkey::BIGINT * 64 + row_number() OVER (PARTITION BY l_orderkey ORDER BY l_partkey, l_suppkey, l_linenumber, floor(l_extendedprice * 100 + 0.5)) AS pid,
             (7919 * l_orderkey::BIGINT + 104729 * l_partkey::BIGINT + 1299709 * l_linenumber::BIGINT) % 10007 AS u,
             (15485863 * l_orderkey::BIGINT + 32452843 * l_partkey::BIGINT + 49979687 * l_linenumber::BIGINT) % 2001 - 1000 AS dx,
             (67867967 * l_orderkey::BIGINT + 86028121 * l_partkey::BIGINT + 7 * floor(l_extendedprice * 100 + 0.5)::BIGINT) % 2001 - 1000 AS dy
      FROM lineitem) WHERE dx * dx + dy * dy <= 1000000) JOIN field f ON f.tree_id = sk)
WHERE z > {min_z}"""


_RAW = """
SELECT area_id, pid, x, y, z, 5 AS cls FROM forest0
UNION ALL SELECT (o_custkey % 14)::INTEGER, -o_orderkey::BIGINT * 2 - 2, 15485863 * o_orderkey::BIGINT % 110001 - 2000, 32452843 * o_orderkey::BIGINT % 20001 - 2000, 7919 * o_orderkey::BIGINT % 300, 2 FROM orders
UNION ALL SELECT (user_id % 14)::INTEGER, -event_id::BIGINT * 2 - 1, 104729 * event_id::BIGINT % 110001 - 2000, 1299709 * event_id::BIGINT % 20001 - 2000, 91 * event_id::BIGINT % 40000, 7 FROM events WHERE event_type = 'error'"""


def near(name: str, src: str, r: int, extra: str = "", strict: bool = True, keys: str = "area_id", cond: str = "") -> tuple[str, str]:
    """Ordered pairs by bands in x and y; ``extra``: columns carried as p_ and q_."""
    cols = "".join(f", a.{c} AS p_{c}, b.{c} AS q_{c}" for c in extra.split())
    eq = " AND ".join(f"a.{k} = b.{k}" for k in keys.split())
    op = "<" if strict else "<="
    ks = ", ".join(f"a.{k}" for k in keys.split())
    return name, (
        f"SELECT {ks}, a.pid AS p, b.pid AS q, (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) AS d2, a.z - b.z AS dz{cols} FROM {src} a JOIN {src} b ON {eq} "
        f"AND b.x BETWEEN a.x - {r} AND a.x + {r} AND b.y BETWEEN a.y - {r} AND a.y + {r} AND a.pid <> b.pid "
        f"WHERE (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) {op} {r * r} {cond}"
    )


def near_in_cells(name: str, src: str, r: int) -> list[tuple[str, str]]:
    """The same pairs through cells of side r, for clouds in which bands hold many points."""
    return [
        (f"{name}_to", f"SELECT area_id, pid AS q, x AS qx, y AS qy, z AS qz, floor(x / {r}.0) + i AS cx, floor(y / {r}.0) + j AS cy FROM {src}, (SELECT unnest([-1, 0, 1]) AS i), (SELECT unnest([-1, 0, 1]) AS j)"),
        (name, f"SELECT area_id, p, q, (x - qx) * (x - qx) + (y - qy) * (y - qy) AS d2, z - qz AS dz FROM (SELECT *, pid AS p, floor(x / {r}.0) AS cx, floor(y / {r}.0) AS cy FROM {src}) JOIN {name}_to USING (area_id, cx, cy) "
               f"WHERE p <> q AND (x - qx) * (x - qx) + (y - qy) * (y - qy) < {r * r}"),
    ]


def parents(name: str, pts: str, arcs: str, f: str, ln: str) -> list[tuple[str, str]]:
    fp, fq = f"p_{f}", f"q_{f}"
    return [
        (f"{name}_low", f"SELECT p, q, {fq} AS fq, CASE WHEN {ln} = 0 THEN 0.0 ELSE ({fp} - {fq}) / ({ln}) END AS slope FROM {arcs} WHERE {fq} < {fp} OR ({fq} = {fp} AND q < p)"),
        (f"{name}_best", f"SELECT p, q, slope FROM {name}_low QUALIFY row_number() OVER (PARTITION BY p ORDER BY slope DESC, fq, q) = 1"),
        (f"{name}_par", f"SELECT t.pid, coalesce(b.q, t.pid) AS parent, b.slope FROM {pts} t LEFT JOIN {name}_best b ON t.pid = b.p"),
    ]


def roots(name: str, par: str, node: str = "pid", to: str = "parent") -> list[tuple[str, str]]:
    return [
        (f"{name}_walk", f"SELECT {node} AS n, {to} AS r FROM {par} UNION ALL SELECT w.n, g.{to} FROM {name}_walk w JOIN {par} g ON g.{node} = w.r WHERE g.{to} <> w.r"),
        (name, f"SELECT w.n AS pid, w.r AS root FROM {name}_walk w JOIN {par} g ON g.{node} = w.r AND g.{to} = w.r"),
    ]


def components(name: str, nodes: str, edges: str) -> list[tuple[str, str]]:
    """(n, component): the smallest label runs along the edges, one row a node; ``nodes``(root), ``edges``(a, b)."""
    return [
        (f"{name}_und", f"SELECT a AS u, b AS v FROM {edges} UNION SELECT b, a FROM {edges}"),
        (f"{name}_reach", f"SELECT root, root FROM {nodes} UNION (SELECT DISTINCT ON (u.n) u.n, v.m FROM recurring.{name}_reach u JOIN {name}_und e ON e.u = u.n JOIN {name}_reach v ON v.n = e.v WHERE v.m < u.m ORDER BY u.n, v.m)"),
        (name, f"SELECT n, m AS component FROM {name}_reach"),
    ]


def labels(name: str, tops: str, edges: str) -> list[tuple[str, str]]:
    return [
        *components(f"{name}_cc", tops, edges),
        (name, f"SELECT t.root, first_value(t.root) OVER (PARTITION BY c.component ORDER BY t.f, t.root) AS label FROM {tops} t JOIN {name}_cc c ON c.n = t.root"),
    ]


def scored(name: str, pairs: str, tops: str, keys: str) -> tuple[str, str]:
    return name, f"SELECT {keys}, a, b, smin, smax, ta.f AS fa, tb.f AS fb, smin - greatest(ta.f, tb.f) AS pers, smax - greatest(ta.f, tb.f) AS pers_max FROM {pairs} JOIN {tops} ta ON ta.root = a JOIN {tops} tb ON tb.root = b"


def premerged(name: str, pairs: str, tops: str, keys: str, rounds: int = 3) -> list[tuple[str, str]]:
    """name_s (scored pairs), name_t (minima), name_m (root, dest) after ``rounds`` passes over zero pairs."""
    out = [scored(f"{name}_s0", pairs, tops, keys), (f"{name}_t0", f"SELECT root, f FROM {tops}"), (f"{name}_m0", f"SELECT root, root AS dest FROM {tops}")]
    for k in range(rounds):
        s, t, m = f"{name}_s{k}", f"{name}_t{k}", f"{name}_m{k}"
        out += [
            (f"{name}_z{k}", f"SELECT CASE WHEN fa > fb OR (fa = fb AND a > b) THEN a ELSE b END AS root, CASE WHEN fa > fb OR (fa = fb AND a > b) THEN b ELSE a END AS low, least(fa, fb) AS lf FROM {s} WHERE pers = 0"),
            (f"{name}_p{k}", f"SELECT root, low FROM {name}_z{k} QUALIFY row_number() OVER (PARTITION BY root ORDER BY lf, low) = 1"),
            (f"{name}_q{k}", f"SELECT t.root AS pid, coalesce(p.low, t.root) AS parent FROM {t} t LEFT JOIN {name}_p{k} p USING (root)"),
            *roots(f"{name}_r{k}", f"{name}_q{k}"),
            (f"{name}_t{k + 1}", f"SELECT root, f FROM {t} WHERE root IN (SELECT root FROM {name}_r{k})"),
            (f"{name}_m{k + 1}", f"SELECT m.root, r.root AS dest FROM {m} m JOIN {name}_r{k} r ON r.pid = m.dest"),
            (f"{name}_g{k}", f"SELECT {keys}, least(ra.root, rb.root) AS a, greatest(ra.root, rb.root) AS b, min(smin) AS smin, max(smax) AS smax FROM {s} JOIN {name}_r{k} ra ON ra.pid = a JOIN {name}_r{k} rb ON rb.pid = b WHERE ra.root <> rb.root GROUP BY ALL"),
            scored(f"{name}_s{k + 1}", f"{name}_g{k}", f"{name}_t{k + 1}", keys),
        ]
    return [*out, (f"{name}_s", f"SELECT * FROM {name}_s{rounds}"), (f"{name}_t", f"SELECT * FROM {name}_t{rounds}"), (f"{name}_m", f"SELECT * FROM {name}_m{rounds}")]


PLANE, SPACE = "sqrt(d2::DOUBLE) * 1000", "sqrt((d2 + dz * dz)::DOUBLE) * 1000"
#: The walk accepts half a metre in every area of the forest at the oracle's scale (see eps_ladder and eps_walk).
EPS = 500


def base(shape: str = "cone") -> list[tuple[str, str]]:
    return [("field", _FIELD), ("pts", forest(shape))]


def density(shape: str = "cone") -> list[tuple[str, str]]:
    return [
        *base(shape), near("arcs0", "pts", EPS),
        ("fd", f"SELECT p AS pid, sum(floor(sqrt(d2::DOUBLE) * 1000 + 0.5)::BIGINT) / count(*) AS f, count(*) AS deg FROM arcs0 GROUP BY p"),
        ("dens", f"SELECT t.*, coalesce(fd.f, {EPS * 1000}.0) AS f, coalesce(deg, 0) AS deg FROM pts t LEFT JOIN fd USING (pid)"),
    ]


def watershed(shape: str = "cone") -> list[tuple[str, str]]:
    return [*density(shape), ("arcs", "SELECT a.*, x.f AS p_f, y.f AS q_f FROM arcs0 a JOIN dens x ON x.pid = p JOIN dens y ON y.pid = q"), *parents("d", "dens", "arcs", "f", PLANE), *roots("rt", "d_par")]


def pairs1(shape: str = "cone") -> list[tuple[str, str]]:
    return [
        *watershed(shape), ("tops", "SELECT r.root, f FROM rt r JOIN dens d ON d.pid = r.pid WHERE r.pid = r.root"),
        ("e1", "SELECT a.area_id, q, p_f, q_f, x.root AS ra FROM arcs a JOIN rt x ON x.pid = p WHERE p < q"),
        ("e2", "SELECT e1.area_id, p_f, q_f, ra, y.root AS rb FROM e1 JOIN rt y ON y.pid = q"),
        ("pairs", "SELECT area_id, least(ra, rb) AS a, greatest(ra, rb) AS b, min(greatest(p_f, q_f)) AS smin, max(greatest(p_f, q_f)) AS smax, count(*) AS n_edges FROM e2 WHERE ra <> rb GROUP BY ALL"),
    ]


def clusters(shape: str = "cone", theta: float = 0.7) -> list[tuple[str, str]]:
    return [
        *pairs1(shape), *premerged("one", "pairs", "tops", "area_id", 1),
        ("cutoff", f"SELECT area_id, min(pers) AS lo, max(pers_max) AS hi, min(pers) + (max(pers_max) - min(pers)) * {theta} AS cut FROM one_s GROUP BY area_id"),
        ("merge1", "SELECT a, b FROM one_s JOIN cutoff USING (area_id) WHERE pers <= cut"),
        *labels("lab1", "one_t", "merge1"),
        ("clustered", "SELECT t.area_id, t.pid, t.x, t.y, t.z, t.tree_id, t.grp, l.label AS cid FROM pts t JOIN rt USING (pid) JOIN one_m m ON m.root = rt.root JOIN lab1 l ON l.root = m.dest"),
    ]


def cylinder(shape: str = "cone") -> list[tuple[str, str]]:
    return [
        *clusters(shape), ("par2", f"SELECT area_id, cid, {EPS} AS r, max(z) // 2 AS h, count(*) AS n_points FROM clustered GROUP BY ALL"),
        ("tall", "SELECT c.*, h, c.z::DOUBLE AS up, 1.0 / c.z::DOUBLE AS down, -c.z::DOUBLE AS neg FROM clustered c JOIN par2 USING (area_id, cid)"),
        near("arcs2", "tall", EPS, "up down neg", strict=False, keys="area_id cid", cond="AND abs(a.z - b.z) <= a.h"),
    ]


def side(f: str, theta: float) -> list[tuple[str, str]]:
    """Segmentation by the field ``f``: {f}_lab (pid, label)."""
    n = f"s_{f}"
    return [
        *parents(n, "tall", "arcs2", f, SPACE), *roots(f"{n}_rt", f"{n}_par"),
        (f"{n}_tops", f"SELECT r.root, t.{f} AS f FROM {n}_rt r JOIN tall t ON t.pid = r.pid WHERE r.pid = r.root"),
        # one join after another: the planner knows nothing of a recursive table's size
        (f"{n}_e1", f"SELECT area_id, cid, q, p_{f}, q_{f}, x.root AS ra FROM arcs2 JOIN {n}_rt x ON x.pid = p WHERE p < q"),
        (f"{n}_e2", f"SELECT area_id, cid, p_{f}, q_{f}, ra, y.root AS rb FROM {n}_e1 JOIN {n}_rt y ON y.pid = q"),
        (f"{n}_pairs", f"SELECT area_id, cid, least(ra, rb) AS a, greatest(ra, rb) AS b, min(greatest(p_{f}, q_{f})) AS smin, max(greatest(p_{f}, q_{f})) AS smax FROM {n}_e2 WHERE ra <> rb GROUP BY ALL"),
        *premerged(n, f"{n}_pairs", f"{n}_tops", "area_id, cid"),
        (f"{n}_cut", f"SELECT area_id, cid, min(pers) AS lo, max(pers) AS hi FROM {n}_s GROUP BY ALL"),
        (f"{n}_merge", f"SELECT a, b FROM {n}_s JOIN {n}_cut USING (area_id, cid) WHERE coalesce((pers - lo) / nullif(hi - lo, 0), 0) < {theta}"),
        *labels(f"{n}_lb", f"{n}_t", f"{n}_merge"),
        (f"{f}_lab", f"SELECT r.pid, l.label FROM {n}_rt r JOIN {n}_m m ON m.root = r.root JOIN {n}_lb l ON l.root = m.dest"),
    ]


def trees(shape: str, dominant: str) -> list[tuple[str, str]]:
    up, down = (0.7, 0.1) if dominant == "top" else (0.1, 0.7)
    return [
        *cylinder(shape), *side("up", up), *side("down", down),
        ("seg", "SELECT t.area_id, t.pid, t.x, t.y, t.z, t.cid, t.tree_id, u.label AS up, d.label AS down, min(t.pid) OVER (PARTITION BY t.area_id, t.cid, u.label, d.label) AS seg FROM tall t JOIN up_lab u USING (pid) JOIN down_lab d USING (pid)"),
    ]


def query(parts: list[tuple[str, str]], final: str) -> str:
    def head(n: str) -> str:
        if n.endswith("_reach"):
            return f"{n}(n, m) USING KEY (n) AS"
        return f"{n} AS" if n.endswith("_walk") else f"{n} AS MATERIALIZED"

    body = ",\n".join(f"{head(n)} ({b})" for n, b in parts)
    return f"WITH RECURSIVE {body}\n{final}"


RAW = [("field", _FIELD), ("forest0", forest("cone", 0)), ("raw", _RAW)]
