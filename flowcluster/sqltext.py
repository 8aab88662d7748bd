"""SQL for the registered queries: common table expressions that build the same graphs, modules and moves."""

from __future__ import annotations

S, N, R = 1_000_000_000, 2_000_000_000, 3_000_000_000

LINKS = {
    "copurchase": "WITH r AS (SELECT DISTINCT l_orderkey AS k, l_partkey AS x FROM lineitem) SELECT a.x AS src, b.x AS dst, count(*)::BIGINT AS w FROM r a JOIN r b ON a.k = b.k AND a.x < b.x GROUP BY 1, 2",
    "cosupply": "WITH r AS (SELECT DISTINCT l_orderkey AS k, l_suppkey AS x FROM lineitem) SELECT a.x AS src, b.x AS dst, count(*)::BIGINT AS w FROM r a JOIN r b ON a.k = b.k AND a.x < b.x GROUP BY 1, 2",
    "trade": f"SELECT o_custkey AS src, l_suppkey + {S} AS dst, count(*)::BIGINT AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2",
    "geo": f"SELECT c_custkey AS src, c_nationkey::BIGINT + {N} AS dst, 1::BIGINT AS w FROM customer UNION ALL SELECT s_suppkey + {S}, s_nationkey::BIGINT + {N}, 1::BIGINT FROM supplier UNION ALL SELECT n_nationkey::BIGINT + {N}, n_regionkey::BIGINT + {R}, 1::BIGINT FROM nation",
    "weblink": "WITH h AS (SELECT page_id AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS p FROM pages) SELECT src, ('0x' || substr(md5(p), 1, 15))::BIGINT + 1152921504606846976 AS dst, count(*)::BIGINT AS w FROM h GROUP BY 1, 2",
    "coactive": "WITH r AS (SELECT DISTINCT event_type AS k, date_trunc('hour', ts) AS h, user_id AS x FROM events) SELECT a.x AS src, b.x AS dst, count(*)::BIGINT AS w FROM r a JOIN r b ON a.k = b.k AND a.h = b.h AND a.x < b.x GROUP BY 1, 2",
    "blocks": """WITH c AS (SELECT c_custkey AS v, c_nationkey AS n, (row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1) // 12 AS b FROM customer),
 o AS (SELECT o_orderkey AS k, o_custkey AS a, lead(o_custkey) OVER (ORDER BY o_orderkey) AS b FROM orders),
 l AS (SELECT x.v AS src, y.v AS dst, 1 AS w FROM c x JOIN c y ON x.n = y.n AND x.b = y.b AND x.v < y.v
  UNION ALL SELECT least(a, b), greatest(a, b), 1 FROM o WHERE k % 5 = 0 AND a <> b)
 SELECT src, dst, sum(w)::BIGINT AS w FROM l GROUP BY 1, 2""",
    "neardup": r"""WITH d AS (SELECT doc_id, string_split(regexp_replace(trim(lower(text)), '\s+', ' ', 'g'), ' ') AS ws FROM documents),
 s AS (SELECT doc_id, list_distinct(list_transform(range(1, greatest(len(ws) - 4, 1) + 1), lambda i: array_to_string(ws[i:i+4], ' '))) AS runs FROM d),
 r AS (SELECT doc_id, len(runs) AS n, unnest(runs) AS run FROM s),
 f AS (SELECT run FROM r GROUP BY run HAVING count(*) > 1),
 p AS (SELECT a.doc_id AS src, b.doc_id AS dst, a.n AS na, b.n AS nb, count(*) AS k FROM r a JOIN f USING (run) JOIN r b ON a.run = b.run AND a.doc_id < b.doc_id GROUP BY 1, 2, 3, 4)
 SELECT src, dst, floor(k::DOUBLE / (na + nb - k) * 100)::BIGINT AS w FROM p WHERE k::DOUBLE / (na + nb - k) >= 0.5""",
    "knn": """WITH e AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS x FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL),
 u AS (SELECT vec_id, list_transform(x, lambda y: y / sqrt(list_inner_product(x, x))) AS x FROM e),
 c AS (SELECT a.vec_id AS s, b.vec_id AS d, round(list_inner_product(a.x, b.x), 6) AS c FROM u a JOIN u b ON a.vec_id <> b.vec_id),
 r AS (SELECT *, row_number() OVER (PARTITION BY s ORDER BY c DESC, d) AS r FROM c)
 SELECT src, dst, w FROM (SELECT least(s, d) AS src, greatest(s, d) AS dst, max(round(c * 1000))::BIGINT AS w FROM r WHERE r <= 10 AND c > 0 GROUP BY 1, 2) WHERE w > 0""",
    "partsupp": f"SELECT l_partkey AS src, l_suppkey + {S} AS dst, count(*)::BIGINT AS w FROM lineitem GROUP BY 1, 2",
    "talk": "SELECT src, dst, 1::BIGINT AS w FROM (SELECT conv_id * 1000 + turn AS src, lead(conv_id * 1000 + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS dst FROM conversations) WHERE dst IS NOT NULL",
}

COACTIVE_CLASSES = """WITH r AS (SELECT DISTINCT event_type AS k, date_trunc('hour', ts) AS h, user_id AS x FROM events WHERE event_type IS NOT NULL AND ts IS NOT NULL AND user_id IS NOT NULL),
 s AS (SELECT x, list({'k': k, 'h': h} ORDER BY k, h) AS g, count(*)::BIGINT AS n FROM r GROUP BY x),
 c AS (SELECT x, n, min(x) OVER (PARTITION BY g) AS name FROM s),
 m AS (SELECT r.* FROM r JOIN c USING (x) WHERE x = name)
 SELECT 'link' AS kind, a.x AS src, b.x AS dst, count(*)::BIGINT AS w FROM m a JOIN m b ON a.k = b.k AND a.h = b.h AND a.x < b.x GROUP BY 1, 2, 3
 UNION ALL SELECT 'member', name, x, n FROM c"""

NEARDUP_CLASSES = r"""WITH d AS (SELECT doc_id, string_split(regexp_replace(trim(lower(text)), '\s+', ' ', 'g'), ' ') AS ws FROM documents WHERE doc_id IS NOT NULL AND text IS NOT NULL),
 s AS (SELECT doc_id, list_sort(list_distinct(list_transform(range(1, greatest(len(ws) - 4, 1) + 1), lambda i: array_to_string(ws[i:i+4], ' ')))) AS runs FROM d),
 c AS (SELECT doc_id, runs, min(doc_id) OVER (PARTITION BY runs) AS name FROM s),
 r AS (SELECT name, len(runs) AS n, unnest(runs) AS run FROM c WHERE doc_id = name),
 f AS (SELECT run FROM r GROUP BY run HAVING count(*) > 1),
 p AS (SELECT a.name AS src, b.name AS dst, a.n AS na, b.n AS nb, count(*) AS k FROM r a JOIN f USING (run) JOIN r b ON a.run = b.run AND a.name < b.name GROUP BY 1, 2, 3, 4)
 SELECT 'link' AS kind, src, dst, floor(k::DOUBLE / (na + nb - k) * 100)::BIGINT AS w FROM p WHERE k::DOUBLE / (na + nb - k) >= 0.5
 UNION ALL SELECT DISTINCT 'member', name, doc_id, 100::BIGINT FROM c"""

TRUTH = {
    "geo": f"SELECT src AS v, dst AS module FROM links WHERE src < {N} UNION ALL SELECT src, src FROM links WHERE src >= {N} UNION SELECT dst, dst FROM links WHERE src >= {N}",
    "blocks": "SELECT v, min(v) OVER (PARTITION BY n, b) AS module FROM (SELECT c_custkey AS v, c_nationkey AS n, (row_number() OVER (PARTITION BY c_nationkey ORDER BY c_custkey) - 1) // 12 AS b FROM customer)",
}


def xl(e: str) -> str:
    return f"(CASE WHEN ({e}) > 0 THEN ({e}) * log2({e}) ELSE 0 END)"


def graph(name: str) -> str:
    """links, arcs, vertices and totals of a graph."""
    return f"""links AS ({LINKS[name]}),
arcs AS (SELECT src, dst, w FROM links UNION ALL SELECT dst, src, w FROM links),
vertices AS (SELECT src AS v, count(*)::BIGINT AS deg, sum(w)::BIGINT AS strength, sum(w)::BIGINT AS flow FROM arcs GROUP BY src),
totals AS (SELECT sum(flow)::DOUBLE AS t FROM vertices),
entropy AS (SELECT -sum({xl("flow / t")}) AS e FROM vertices, totals)"""


def modules(n: str = "", a: str = "assign", arcs: str = "arcs", vertices: str = "vertices") -> str:
    """modules{n} of the assignment {a}."""
    return f"""flows{n} AS (SELECT module, sum(flow)::BIGINT AS flow, count(*)::BIGINT AS members FROM {vertices} JOIN {a} USING (v) GROUP BY module),
exits{n} AS (SELECT x.module, sum(w)::BIGINT AS exit FROM {arcs} JOIN {a} x ON src = x.v JOIN {a} y ON dst = y.v WHERE x.module <> y.module GROUP BY 1),
modules{n} AS (SELECT module, flow, coalesce(exit, 0)::BIGINT AS exit, members FROM flows{n} LEFT JOIN exits{n} USING (module))"""


def length(n: str = "") -> str:
    """The expanded length of modules{n} as one expression over (modules, totals, entropy)."""
    return f"""SELECT sum(exit)::BIGINT AS total_exit, count(*)::BIGINT AS modules,
 round({xl("sum(exit) / any_value(t)")} - 2 * sum({xl("exit / t")}) + sum({xl("(exit + flow) / t")}) + any_value(e), 9) AS codelength FROM modules{n}, totals, entropy"""


REPORT_PARTS = f"""ln AS (SELECT {xl("sum(exit) / any_value(t)")} - 2 * sum({xl("exit / t")}) + sum({xl("(exit + flow) / t")}) + any_value(e) AS l FROM modules, totals, entropy),
ix AS (SELECT -sum(exit / t * log2(exit / s)) AS i FROM modules, totals, (SELECT sum(exit)::DOUBLE AS s FROM modules) WHERE exit > 0)"""

REPORT = f"""SELECT part, round(bits, 9) AS bits FROM (
 SELECT 'node_entropy' AS part, e AS bits FROM entropy UNION ALL SELECT 'one_module', e FROM entropy
 UNION ALL SELECT 'singletons', {xl("sum(strength) / any_value(t)")} - 2 * sum({xl("strength / t")}) + sum({xl("(strength + flow) / t")}) + any_value(e) FROM vertices, totals, entropy
 UNION ALL SELECT 'index_bits', i FROM ix UNION ALL SELECT 'module_bits', l - i FROM ln, ix UNION ALL SELECT 'codelength', l FROM ln)"""


def candidates(n: str = "", a: str = "assign") -> str:
    """cand{n}: the cost of every candidate move under assignment {a} and modules{n}."""
    p = {
        "left": "(ma.exit - s.strength + 2 * coalesce(o.w, 0))", "right": "(mb.exit + s.strength - 2 * c.w)",
    }
    both = f"(q.q + {p['left']} - ma.exit + {p['right']} - mb.exit)"
    x = lambda e: xl(f"({e}) / t.t")
    cost = (
        f"{x(both)} - {x('q.q')} - 2 * ({x(p['left'])} - {x('ma.exit')} + {x(p['right'])} - {x('mb.exit')})"
        f" + {x(p['left'] + ' + ma.flow - s.flow')} - {x('ma.exit + ma.flow')} + {x(p['right'] + ' + mb.flow + s.flow')} - {x('mb.exit + mb.flow')}"
    )
    return f"""tom{n} AS (SELECT src, module, sum(w)::BIGINT AS w FROM arcs JOIN {a} ON dst = v GROUP BY 1, 2),
cand{n} AS (SELECT c.src AS v, f.module AS module_from, c.module AS module_to, coalesce(o.w, 0)::BIGINT AS w_old, c.w AS w_new,
 ma.members AS members_a, mb.members AS members_b, round({cost}, 12) AS delta
 FROM tom{n} c JOIN {a} f ON c.src = f.v AND c.module <> f.module LEFT JOIN tom{n} o ON o.src = c.src AND o.module = f.module
 JOIN vertices s ON s.v = c.src JOIN modules{n} ma ON ma.module = f.module JOIN modules{n} mb ON mb.module = c.module,
 (SELECT sum(exit) AS q FROM modules{n}) q, totals t)"""


def best(n: str = "", rule: str = "NOT (members_a = 1 AND members_b = 1) OR module_to < module_from") -> str:
    """best{n}: the best allowed move of each vertex."""
    return f"""best{n} AS (SELECT v, module_from, module_to, delta FROM (SELECT *, row_number() OVER (PARTITION BY v ORDER BY delta, module_to) AS rn FROM cand{n} WHERE delta < -1e-12 AND ({rule})) WHERE rn = 1)"""


def swept(sweeps: int) -> str:
    """assign{sweeps}: single vertices after so many unconditional sweeps."""
    out = ["assign0 AS (SELECT v, v AS module FROM vertices)"]
    for k in range(sweeps):
        out += [modules(str(k), f"assign{k}"), candidates(str(k), f"assign{k}"), best(str(k))]
        out.append(f"assign{k + 1} AS (SELECT a.v, coalesce(b.module_to, a.module) AS module FROM assign{k} a LEFT JOIN best{k} b ON a.v = b.v)")
    return ",\n".join(out)


def contracted(a: str = "assign", arcs: str = "arcs") -> str:
    return f"SELECT x.module AS src, y.module AS dst, sum(w)::BIGINT AS w FROM {arcs} JOIN {a} x ON src = x.v JOIN {a} y ON dst = y.v WHERE x.module <> y.module GROUP BY 1, 2"


def parted(scheme: str, p: int, d_high: int | None = None) -> str:
    """parted: arcs with part and hub flags; hubs."""
    d = d_high or p
    if scheme == "one_d":
        return f"hubs AS (SELECT v, deg FROM vertices WHERE false), parted AS (SELECT (((src % {p}) + {p}) % {p})::INTEGER AS part, src, dst, w, false AS src_hub, false AS dst_hub FROM arcs)"
    own = lambda c: f"((({c} % {p}) + {p}) % {p})"
    return f"""hubs AS (SELECT v, deg FROM vertices WHERE deg >= {d}),
parted AS (SELECT (CASE WHEN a.v IS NOT NULL THEN {own("dst")} ELSE {own("src")} END)::INTEGER AS part, src, dst, w, a.v IS NOT NULL AS src_hub, b.v IS NOT NULL AS dst_hub
 FROM arcs LEFT JOIN hubs a ON src = a.v LEFT JOIN hubs b ON dst = b.v)"""


def parted_in_blocks(p: int) -> str:
    """parted, by ranges of ids: bounds are the last ids of the slices that reach each p-th of the arcs."""
    return f"""hubs AS (SELECT v, deg FROM vertices WHERE false),
ends AS (SELECT min(v) AS low, (max(v) - min(v) + {64 * p}) // {64 * p} AS width, sum(deg) AS m FROM vertices),
slices AS (SELECT (v - low) // width AS i, sum(deg) AS deg, max(v) AS last FROM vertices, ends GROUP BY 1),
upto AS (SELECT last, sum(deg) OVER (ORDER BY i) * {p} AS n FROM slices),
bounds AS (SELECT j, min(last) AS last FROM upto, ends, range(1, {p}) r(j) WHERE n >= m * j GROUP BY j),
owners AS (SELECT v, (SELECT count(*) FROM bounds WHERE v > last)::INTEGER AS owner FROM vertices),
parted AS (SELECT o.owner AS part, src, dst, w, false AS src_hub, false AS dst_hub FROM arcs JOIN owners o ON src = v)"""


def ghosts_in_blocks() -> str:
    return "SELECT DISTINCT part, dst AS v FROM parted JOIN owners ON dst = v WHERE owner <> part"


def placed(experiment: str, names: tuple[str, ...], ps: tuple[int, ...]) -> str:
    """Loads or ghosts of all placements."""
    parts = []
    for name in names:
        for p in ps:
            for scheme, kind in (("one_d", "one_d"), ("delegate", "delegate"), ("delegate_rebalanced", "delegate")):
                if experiment == "x5_ghosts":
                    rows = rebalanced_ghosts(p) if scheme == "delegate_rebalanced" else per_part(p, ghosts(p), "ghosts")
                elif scheme == "delegate_rebalanced":
                    rows = rebalanced(p)
                else:
                    rows = per_part(p, "SELECT part FROM parted", "arcs")
                ctes = f"WITH {graph(name)},\n{parted(kind, p)}"
                ctes += f",\n{rows}" if rows.startswith("c AS") else f"\n{rows}"
                parts.append(f"SELECT '{name}' AS graph, {p}::INTEGER AS p, '{scheme}' AS scheme, * FROM ({ctes})")
    return "\nUNION ALL ".join(parts)


def per_part(p: int, rows: str, name: str) -> str:
    return f"SELECT i::INTEGER AS part, coalesce(n, 0)::BIGINT AS {name} FROM range({p}) r(i) LEFT JOIN (SELECT part, count(*) AS n FROM ({rows}) GROUP BY part) ON part = i"


def ghosts(p: int, parted: str = "parted") -> str:
    return f"SELECT DISTINCT part, v FROM (SELECT part, src AS v, src_hub AS hub FROM {parted} UNION ALL SELECT part, dst, dst_hub FROM {parted}) WHERE NOT hub AND ((v % {p}) + {p}) % {p} <> part"


def shifted(p: int) -> str:
    """e: how many hub arcs leave each part and how many it takes, with the numbers of the first of both."""
    return f"""c AS (SELECT i AS part, coalesce(n, 0) AS n, coalesce(h, 0) AS h FROM range({p}) r(i) LEFT JOIN (SELECT part, count(*) AS n, count(*) FILTER (src_hub) AS h FROM parted GROUP BY part) ON part = i),
t AS (SELECT ceil(sum(n) / {p}) AS t FROM c),
d AS (SELECT part, n, least(greatest(n - t, 0), h) AS s, greatest(t - n, 0) AS f FROM c, t),
e AS (SELECT *, sum(s) OVER () AS ss, sum(f) OVER () AS ff, sum(s) OVER (ORDER BY part) - s AS s0, sum(f) OVER (ORDER BY part) - f AS f0 FROM d)"""


def rebalanced(p: int) -> str:
    """Loads after the correction, in closed form."""
    return f"""{shifted(p)}
SELECT part::INTEGER AS part, (n - greatest(0, least(s, ff - s0)) + greatest(0, least(f, ss - f0)))::BIGINT AS arcs FROM e"""


def rebalanced_ghosts(p: int) -> str:
    """Ghosts after the correction: of each part's hub arcs the first by (dst, src) leave, in order of their parts."""
    return f"""{shifted(p)},
ranked AS (SELECT *, row_number() OVER (PARTITION BY part, src_hub ORDER BY dst, src) - 1 AS rank FROM parted),
placed AS (SELECT k.*, CASE WHEN src_hub AND rank < s THEN s0 + rank END AS place FROM ranked k JOIN e USING (part)),
corrected AS (SELECT coalesce(e.part, k.part)::INTEGER AS part, src, dst, w, src_hub, dst_hub FROM placed k LEFT JOIN e ON e.f > 0 AND place >= e.f0 AND place < e.f0 + e.f)
{per_part(p, ghosts(p, "corrected"), "ghosts")}"""


def stats(p: int) -> str:
    """stats: each part's share of every module of assign."""
    own = f"((v % {p}) + {p}) % {p}"
    return f"""owned AS (SELECT ({own})::INTEGER AS part, module, sum(flow)::BIGINT AS flow, count(*)::BIGINT AS members FROM vertices JOIN assign USING (v) GROUP BY 1, 2),
share AS (SELECT part, x.module, sum(CASE WHEN x.module <> y.module THEN w ELSE 0 END)::BIGINT AS exit FROM parted JOIN assign x ON src = x.v JOIN assign y ON dst = y.v GROUP BY 1, 2),
stats AS (SELECT coalesce(o.part, s.part) AS part, coalesce(o.module, s.module) AS module, coalesce(flow, 0)::BIGINT AS flow, coalesce(exit, 0)::BIGINT AS exit, coalesce(members, 0)::BIGINT AS members FROM owned o FULL JOIN share s ON o.part = s.part AND o.module = s.module),
routes AS (SELECT (((v % {p}) + {p}) % {p})::INTEGER AS from_part, part AS to_part, v FROM ({ghosts(p)}))"""


MESSAGES = """msgs AS (SELECT from_part, to_part, r.v, a.module, flow, exit, members, row_number() OVER (PARTITION BY from_part, to_part, a.module ORDER BY r.v) > 1 AS is_sent
 FROM routes r JOIN assign a ON r.v = a.v JOIN stats s ON s.part = from_part AND s.module = a.module)"""

QUALITY = """cells AS (SELECT x.module AS x, y.module AS y, count(*)::DOUBLE AS n FROM a x JOIN b y USING (v) GROUP BY 1, 2),
m AS (SELECT *, sum(n) OVER (PARTITION BY x) AS nx, sum(n) OVER (PARTITION BY y) AS ny, sum(n) OVER () AS t FROM cells),
hx AS (SELECT sum(-(nx / t) * ln(nx / t)) AS h, sum(nx * (nx - 1) / 2) AS p FROM (SELECT DISTINCT x, nx, t FROM m)),
hy AS (SELECT sum(-(ny / t) * ln(ny / t)) AS h, sum(ny * (ny - 1) / 2) AS p FROM (SELECT DISTINCT y, ny, t FROM m)),
i AS (SELECT sum(n / t * ln(n * t / (nx * ny))) AS i, sum(n * (n - 1) / 2) AS p FROM m),
k AS (SELECT sum(nx / t * f) AS f, sum(nx / t * j) AS j FROM (SELECT x, nx, t, max(2 * n / (nx + ny)) AS f, max(n / (nx + ny - n)) AS j FROM m GROUP BY x, nx, t))
SELECT round(2 * i.i / (hx.h + hy.h), 9) AS nmi, round(i.i / greatest(hx.h, hy.h), 9) AS nmi_max, round(i.i / sqrt(hx.h * hy.h), 9) AS nmi_sqrt,
 round(2 * i.p / (hx.p + hy.p), 9) AS f_pair, round(k.f, 9) AS f_match, round(i.p / (hx.p + hy.p - i.p), 9) AS jaccard, round(k.j, 9) AS jaccard_match FROM hx, hy, i, k"""
