"""The town carrier and every step of the audit as chained DuckDB expressions, for comparison."""

from __future__ import annotations

STEPS: list[tuple[str, str]] = []


def step(name: str, sql: str) -> None:
    STEPS.append((name, sql))


step("parts", "SELECT p_partkey k, p_partkey // 4 s, p_partkey % 4 slot, p_size d, p_name || ' ' || lower(p_type) own_nm, lower(p_brand) brand FROM part")
step("stations", "SELECT s, d ad, own_nm nm, brand area_brand, d NOT BETWEEN 11 AND 20 has FROM parts WHERE slot = 0")
step(
    "town",
    """SELECT p.k, p.s, p.slot, p.d, a.ad, a.nm, b.nm next_nm, p.brand, a.has, coalesce(a.has AND b.has, false) next_has,
    CASE WHEN NOT a.has THEN NULL WHEN p.d = 4 THEN NULL WHEN p.d IN (3, 8) AND coalesce(a.has AND b.has, false) THEN 2 * (p.s + 1)
         WHEN a.ad BETWEEN 21 AND 23 AND p.slot >= 2 THEN 2 * p.s + 1 ELSE 2 * p.s END area,
    CASE WHEN NOT a.has THEN 'CR' WHEN a.ad BETWEEN 21 AND 23 THEN 'MG' WHEN p.d = 1 THEN 'ER' WHEN p.d = 2 AND b.nm IS NOT NULL THEN 'ER'
         WHEN p.d = 3 AND coalesce(a.has AND b.has, false) THEN 'MV' WHEN p.d = 8 AND coalesce(a.has AND b.has, false) THEN 'ER'
         WHEN p.d = 4 THEN 'GR' WHEN p.d = 7 THEN 'DL' ELSE 'OK' END planted,
    CAST((p.s % 40) * 700 + (p.slot % 2) * 60 + CASE WHEN p.d = 7 THEN 5000 ELSE 0 END AS DOUBLE) x,
    CAST((p.s // 40) * 700 + (p.slot // 2) * 40 + CASE WHEN p.d = 7 THEN 900000 ELSE 0 END AS DOUBLE) y
    FROM parts p JOIN stations a ON a.s = p.s LEFT JOIN stations b ON b.s = p.s + 1""",
)
step(
    "areas",
    """SELECT s, ad, CASE WHEN ad BETWEEN 36 AND 37 THEN 'Platform ' || (s % 9 + 1) ELSE nm END nm, CASE WHEN ad BETWEEN 31 AND 33 THEN area_brand END alt, 2 * s + h a, CAST((s % 40) * 700 AS DOUBLE) x, CAST((s // 40) * 700 AS DOUBLE) y
    FROM stations, (VALUES (0), (1)) v(h) WHERE has AND (h = 0 OR ad BETWEEN 21 AND 23)""",
)
step("grouped", "SELECT s // 8 g, a, x, y FROM areas WHERE ad BETWEEN 24 AND 30 OR (ad BETWEEN 21 AND 23 AND s % 2 = 0 AND a % 2 = 0)")
step(
    "tag_rows",
    """SELECT k object_id, 0 rank, 'name' tag_key, CASE WHEN d = 1 THEN 'Track ' || (k % 20) || 'b' WHEN d = 6 THEN substr(nm, 1, 1) || substr(nm, 3) ELSE nm END label FROM town
    UNION ALL SELECT k, 4, 'official_name', nm || ' stop' FROM town WHERE d = 3 OR ad BETWEEN 36 AND 37
    UNION ALL SELECT k, 7, 'short_name', next_nm FROM town WHERE d = 2 AND next_nm IS NOT NULL
    UNION ALL SELECT k, 10, 'alt_name', brand FROM town WHERE d = 5""",
)
step("labels", "SELECT object_id, tag_key, label, rank FROM (SELECT *, row_number() OVER (PARTITION BY object_id, label ORDER BY rank) r FROM tag_rows) WHERE r = 1")
step("area_labels", "SELECT a, 'name' tag_key, nm label FROM areas UNION ALL SELECT a, 'alt_name', alt FROM areas WHERE alt IS NOT NULL AND alt <> nm")
step(
    "idents",
    """SELECT t.k || '|' || l.label i, t.k object_id, l.label, l.tag_key, l.inherited, l.owner_id, l.tag_key = 'alt_name' is_alt, t.x, t.y, t.area + 1000000000 area_id,
    coalesce('R' || (t.area + 1000000000), 'O' || t.k) cluster0
    FROM town t JOIN (
      SELECT object_id, tag_key, label, false inherited, object_id owner_id FROM labels
      UNION ALL SELECT t.k, a.tag_key, a.label, true, t.area + 1000000000 FROM town t JOIN area_labels a ON a.a = t.area
      WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.object_id = t.k AND l.label = a.label)
    ) l ON l.object_id = t.k""",
)
GRAMS = "list_distinct([substr('  ' || lower({0}) || '  ', CAST(z AS INT), 3) FOR z IN generate_series(1, greatest(length({0}) + 2, 1))])"
ENDS = "a.i ia, b.i ib, a.object_id oa, b.object_id ob, a.label label_a, b.label label_b, a.tag_key tag_a, b.tag_key tag_b"
BEFORE = "(a.object_id < b.object_id OR (a.object_id = b.object_id AND a.label < b.label))"


def compare(p: str, idents: str = "idents", radius: int = 1000, pairs: str | None = None) -> None:
    """Steps from identifiers to scored pairs and the removal test."""
    plain = f"""SELECT * FROM (SELECT {ENDS}, sqrt((a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y)) dist
      FROM {idents} a JOIN {idents} b ON {BEFORE} AND abs(a.x - b.x) <= {radius} AND abs(a.y - b.y) <= {radius}) WHERE dist <= {radius}"""
    step(f"{p}pairs", pairs or plain)
    step(f"{p}label_pairs0", f"SELECT DISTINCT least(label_a, label_b) la, greatest(label_a, label_b) lb FROM {p}pairs")
    step(
        f"{p}label_pairs",
        f"""SELECT la, lb, len(list_intersect(ga, gb)) shared, len(ga) grams_a, len(gb) grams_b, levenshtein(la, lb) edit,
        CAST(2 AS DOUBLE) * len(list_intersect(ga, gb)) / (len(ga) + len(gb)) dice, CAST(1 AS DOUBLE) - CAST(levenshtein(la, lb) AS DOUBLE) / greatest(length(la), length(lb)) edit_sim
        FROM (SELECT la, lb, {GRAMS.format('la')} ga, {GRAMS.format('lb')} gb FROM {p}label_pairs0)""",
    )
    step(
        f"{p}scored",
        f"""SELECT p.*, dice, edit_sim, CAST(floor((dice + edit_sim) / CAST(2 AS DOUBLE) * (CAST(1 AS DOUBLE) - dist / CAST({4 * radius} AS DOUBLE)) * CAST(1000000 AS DOUBLE) + CAST(0.5 AS DOUBLE)) AS BIGINT) sim
        FROM {p}pairs p JOIN {p}label_pairs l ON l.la = least(label_a, label_b) AND l.lb = greatest(label_a, label_b)""",
    )
    step(
        f"{p}good",
        f"""SELECT i, count(*) good, sum(alt) good_alt FROM (
          SELECT p.ia i, CAST(b.is_alt AS INT) alt FROM {p}scored p JOIN {idents} a ON a.i = p.ia JOIN {idents} b ON b.i = p.ib WHERE a.cluster0 = b.cluster0 AND sim >= 600000
          UNION ALL SELECT p.ib, CAST(a.is_alt AS INT) FROM {p}scored p JOIN {idents} a ON a.i = p.ia JOIN {idents} b ON b.i = p.ib WHERE a.cluster0 = b.cluster0 AND sim >= 600000) GROUP BY i""",
    )
    step(f"{p}removal", removal(p, idents))


def removal(p: str, idents: str, exempt: bool = True) -> str:
    """The removal test; with ``exempt``, failed matches with alternative names do not count."""
    others = "z.size - 1 - (z.alts - CAST(i.is_alt AS INT) - coalesce(g.good_alt, 0))" if exempt else "z.size - 1"
    return f"""SELECT *, others > 0 AND 2 * (others - good) >= others removed FROM (
      SELECT i.*, coalesce(g.good, 0) good, {others} others
      FROM {idents} i JOIN (SELECT cluster0, count(*) size, sum(CAST(is_alt AS INT)) alts FROM {idents} GROUP BY cluster0) z USING (cluster0) LEFT JOIN {p}good g USING (i))"""


def repair(prefix: str, source: str, scored: str = "scored", rounds: int = 4, **judged) -> None:
    """Steps from the split (columns removed) to final clusters, rounds of merges unrolled, and the verdicts."""
    p = prefix
    step(f"{p}split", f"SELECT *, CASE WHEN removed THEN 'I' || object_id || '|' || label ELSE cluster0 END cluster1 FROM {source}")
    step(f"{p}clu0", f"SELECT cluster1 c, count(*) n, max(CASE WHEN NOT removed THEN area_id END) area FROM {p}split GROUP BY cluster1")
    step(
        f"{p}sum0",
        f"""SELECT least(a.cluster1, b.cluster1) ca, greatest(a.cluster1, b.cluster1) cb, sum(sim) total FROM {scored} s JOIN {p}split a ON a.i = s.ia JOIN {p}split b ON b.i = s.ib
        WHERE a.cluster1 <> b.cluster1 GROUP BY 1, 2""",
    )
    step(f"{p}nam0", f"SELECT c cluster1, c cluster_id, 0 round FROM {p}clu0")
    for r in range(rounds):
        step(
            f"{p}cand{r}",
            f"""SELECT *, row_number() OVER (ORDER BY mean DESC, ca, cb) rk FROM (
              SELECT e.ca, e.cb, e.total, a.n na, b.n nb, a.area area_a, b.area area_b, CAST(floor(e.total * CAST(1000 AS DOUBLE) / (a.n * b.n) + CAST(0.5 AS DOUBLE)) AS BIGINT) mean
              FROM {p}sum{r} e JOIN {p}clu{r} a ON a.c = e.ca JOIN {p}clu{r} b ON b.c = e.cb) WHERE mean >= 600000000""",
        )
        step(
            f"{p}walk{r}",
            f"""SELECT CAST(0 AS BIGINT) rk, CAST([] AS VARCHAR[]) used, false ok UNION ALL
            SELECT c.rk, CASE WHEN list_contains(w.used, c.ca) OR list_contains(w.used, c.cb) THEN w.used ELSE list_concat(w.used, [c.ca, c.cb]) END,
            NOT (list_contains(w.used, c.ca) OR list_contains(w.used, c.cb)) FROM {p}walk{r} w JOIN {p}cand{r} c ON c.rk = w.rk + 1""",
        )
        step(f"{p}take{r}", f"SELECT c.* FROM {p}cand{r} c JOIN {p}walk{r} w USING (rk) WHERE w.ok")
        step(
            f"{p}move{r}",
            f"""SELECT CASE WHEN win THEN cb ELSE ca END old, CASE WHEN win THEN ca ELSE cb END new FROM (SELECT *, CASE WHEN area_a IS NOT NULL AND area_b IS NULL THEN true
            WHEN area_b IS NOT NULL AND area_a IS NULL THEN false WHEN na <> nb THEN na > nb WHEN area_a IS NOT NULL THEN area_a <= area_b ELSE ca <= cb END win FROM {p}take{r})""",
        )
        step(f"{p}clu{r + 1}", f"SELECT coalesce(m.new, c.c) c, sum(c.n) n, max(CASE WHEN m.new IS NULL THEN c.area END) area FROM {p}clu{r} c LEFT JOIN {p}move{r} m ON m.old = c.c GROUP BY 1")
        step(
            f"{p}sum{r + 1}",
            f"""SELECT least(a, b) ca, greatest(a, b) cb, sum(total) total FROM (SELECT coalesce(m.new, e.ca) a, coalesce(n.new, e.cb) b, e.total FROM {p}sum{r} e
            LEFT JOIN {p}move{r} m ON m.old = e.ca LEFT JOIN {p}move{r} n ON n.old = e.cb) WHERE a <> b GROUP BY 1, 2""",
        )
        step(f"{p}nam{r + 1}", f"SELECT n.cluster1, coalesce(m.new, n.cluster_id) cluster_id, CASE WHEN m.new IS NOT NULL THEN {r + 1} ELSE n.round END round FROM {p}nam{r} n LEFT JOIN {p}move{r} m ON m.old = n.cluster_id")
    step(f"{p}clustered", f"SELECT s.*, n.cluster_id, n.round, CASE WHEN starts_with(n.cluster_id, 'R') THEN CAST(substr(n.cluster_id, 2) AS BIGINT) END dest_area FROM {p}split s JOIN {p}nam{rounds} n USING (cluster1)")
    judge(p, **judged)


def judge(p: str, alt_counts: str = "is_alt AND gone", strict: str = "2 * {0} > n", town: str = "town", areas: str = "areas", grouped: str = "grouped") -> None:
    """Steps from clusters to verdicts, moves of whole areas and the status of all objects."""
    step(
        f"{p}dest",
        f"""SELECT c.*, f.n_objects, NOT (CASE WHEN c.area_id IS NOT NULL THEN coalesce(c.dest_area = c.area_id, false)
          ELSE coalesce(c.cluster_id = h.home, false) AND f.n_objects = 1 AND c.dest_area IS NULL END) gone
        FROM {p}clustered c JOIN (SELECT cluster_id, count(DISTINCT object_id) n_objects FROM {p}clustered GROUP BY 1) f USING (cluster_id)
        LEFT JOIN (SELECT cluster0, max(cluster_id) home FROM {p}clustered WHERE NOT removed GROUP BY 1) h USING (cluster0)""",
    )
    step(
        f"{p}per",
        f"""SELECT object_id, area_id, kind, cluster_id, dest_area, count(*) n, sum(CAST(gone AND NOT inherited AND NOT is_alt AS INT)) own_left FROM (
          SELECT *, CASE WHEN NOT gone THEN 'stay' WHEN dest_area IS NOT NULL THEN 'area' WHEN n_objects > 1 THEN 'new' ELSE 'alone' END kind FROM {p}dest WHERE NOT ({alt_counts})) GROUP BY ALL""",
    )
    step(
        f"{p}votes",
        f"""SELECT object_id, area_id, sum(n) n, sum(CASE WHEN kind <> 'stay' THEN n ELSE 0 END) n_left, sum(own_left) n_own_left, sum(CASE WHEN kind IN ('new', 'alone') THEN n ELSE 0 END) n_outside,
        coalesce(max(CASE WHEN kind = 'area' THEN n END), 0) n_area, arg_max(dest_area, CASE WHEN kind = 'area' THEN ROW(n, cluster_id) END) to_area0,
        coalesce(max(CASE WHEN kind = 'new' THEN n END), 0) n_new, arg_max(cluster_id, CASE WHEN kind = 'new' THEN ROW(n, cluster_id) END) new_cluster FROM {p}per GROUP BY 1, 2""",
    )
    step(
        f"{p}single",
        f"""SELECT t.k object_id, coalesce(v.verdict, 'OK') verdict, CASE WHEN v.verdict IN ('DL', 'MV') THEN v.area_id END from_area, CASE WHEN v.verdict IN ('MV', 'GR') THEN v.to_area0 END to_area,
        CASE WHEN v.verdict = 'CR' THEN v.new_cluster END proposed FROM {town} t LEFT JOIN (SELECT *, CASE WHEN n_left = 0 THEN 'OK' WHEN area_id IS NOT NULL AND {strict.format('n_outside')} THEN 'DL'
          WHEN area_id IS NOT NULL AND {strict.format('n_area')} THEN 'MV' WHEN area_id IS NULL AND {strict.format('n_area')} THEN 'GR' WHEN {strict.format('n_new')} THEN 'CR' WHEN n_own_left > 0 THEN 'ER' ELSE 'OK' END verdict FROM {p}votes) v ON v.object_id = t.k""",
    )
    step(f"{p}fold", f"SELECT area + 1000000000 from_area, min(to_area) to_area FROM {town} t JOIN {p}single v ON v.object_id = t.k WHERE area IS NOT NULL GROUP BY 1 HAVING count(*) = count(CASE WHEN verdict = 'MV' THEN 1 END) AND min(to_area) = max(to_area)")
    step(
        f"{p}moves",
        f"""SELECT f.from_area, f.to_area, CASE WHEN a.g = b.g THEN 'already_grouped' WHEN (a.g IS NULL) = (b.g IS NULL) THEN 'merge_or_group' ELSE 'join_group' END action,
        CASE WHEN (a.g IS NULL) <> (b.g IS NULL) THEN coalesce(a.g, b.g) + 2000000000 END to_group FROM {p}fold f LEFT JOIN {grouped} a ON a.a + 1000000000 = f.from_area LEFT JOIN {grouped} b ON b.a + 1000000000 = f.to_area""",
    )
    step(
        f"{p}verdicts",
        f"""SELECT v.object_id, CASE WHEN f.from_area IS NULL THEN v.verdict ELSE 'OK' END verdict, CASE WHEN f.from_area IS NULL THEN v.from_area END from_area,
        CASE WHEN f.from_area IS NULL THEN v.to_area END to_area, CASE WHEN f.from_area IS NULL THEN v.proposed END proposed FROM {p}single v LEFT JOIN {p}fold f ON f.from_area = v.from_area""",
    )
    step(f"{p}faults", f"SELECT d.*, v.verdict judged FROM {p}dest d JOIN {p}single v USING (object_id) WHERE d.gone AND NOT d.is_alt AND v.verdict IN ('OK', 'ER') AND (d.inherited OR v.verdict = 'ER')")
    step(f"{p}faulty", f"SELECT DISTINCT owner_id object_id FROM {p}faults WHERE inherited")
    step(
        f"{p}own",
        f"""SELECT object_id, 0 level, verdict FROM {p}verdicts UNION ALL SELECT a.a + 1000000000, 1, CASE WHEN m.from_area IS NOT NULL THEN 'MG' WHEN e.object_id IS NOT NULL THEN 'ER' ELSE 'OK' END
        FROM {areas} a LEFT JOIN (SELECT from_area FROM {p}moves WHERE action <> 'already_grouped') m ON m.from_area = a.a + 1000000000 LEFT JOIN {p}faulty e ON e.object_id = a.a + 1000000000
        UNION ALL SELECT DISTINCT g + 2000000000, 2, CASE WHEN g + 2000000000 IN (SELECT to_group FROM {p}moves WHERE action = 'join_group') THEN 'MG' ELSE 'OK' END FROM {grouped}""",
    )
    step(
        f"{p}status",
        f"""WITH r AS (SELECT *, CASE verdict WHEN 'OK' THEN 0 WHEN 'ER' THEN 2 ELSE 1 END k FROM {p}own),
        u1 AS (SELECT r.object_id, r.level, r.verdict, greatest(r.k, coalesce(b.k, 0)) k FROM r LEFT JOIN (SELECT area + 1000000000 object_id, max(r.k) k FROM {town} t JOIN r ON r.object_id = t.k WHERE area IS NOT NULL GROUP BY 1) b USING (object_id)),
        u2 AS (SELECT u1.object_id, u1.level, u1.verdict, greatest(u1.k, coalesce(b.k, 0)) k FROM u1 LEFT JOIN (SELECT g + 2000000000 object_id, max(u1.k) k FROM {grouped} JOIN u1 ON u1.object_id = a + 1000000000 GROUP BY 1) b USING (object_id))
        SELECT object_id, level, verdict, CASE k WHEN 0 THEN 'fine' WHEN 1 THEN 'suggestion' ELSE 'error' END colour FROM u2""",
    )


compare("")
repair("", "removal")
repair("ns_", "(SELECT * REPLACE (false AS removed) FROM removal)")
compare("rs_", radius=2000)
# the majority at half, over the same clusters
step("half_clustered", "SELECT * FROM clustered")
judge("half_", strict="(2 * {0} >= n AND {0} > 0)")
# alternative names like any other
repair("an_", f"({removal('', 'idents', False)})", alt_counts="false")

# -- lines and areas -------------------------------------------------------------------------------
step(
    "edges_",
    """SELECT k, 'polygon' kind, 0 no, x - 30 ax, y - 30 ay, x + 200 ux, y - 10 uy FROM town WHERE k % 10 = 0 UNION ALL SELECT k, 'polygon', 1, x + 200, y - 10, x - 10, y + 200 FROM town WHERE k % 10 = 0
    UNION ALL SELECT k, 'polygon', 2, x - 10, y + 200, x - 30, y - 30 FROM town WHERE k % 10 = 0 UNION ALL SELECT k, 'line', 0, x - 20, y + 10, x + 300, y + 40 FROM town WHERE k % 10 = 5
    UNION ALL SELECT k, 'point', 0, x, y, x, y FROM town WHERE k % 10 NOT IN (0, 5)""",
)


def _reach(px: str, py: str, e: str) -> str:
    """Distance of a point from an edge."""
    dx, dy = f"({e}.ux - {e}.ax)", f"({e}.uy - {e}.ay)"
    length = f"({dx} * {dx} + {dy} * {dy})"
    t = f"(CASE WHEN {length} > 0 THEN least(greatest((({px} - {e}.ax) * {dx} + ({py} - {e}.ay) * {dy}) / {length}, CAST(0 AS DOUBLE)), CAST(1 AS DOUBLE)) ELSE CAST(0 AS DOUBLE) END)"
    qx, qy = f"({px} - ({e}.ax + {t} * {dx}))", f"({py} - ({e}.ay + {t} * {dy}))"
    return f"sqrt({qx} * {qx} + {qy} * {qy})"


def _turn(e: str, x: str, y: str) -> str:
    return f"(({e}.ux - {e}.ax) * ({y} - {e}.ay) - ({e}.uy - {e}.ay) * ({x} - {e}.ax))"


def _ray(e: str, f: str) -> str:
    """Whether a ray from the first place of f crosses the edge e of a polygon."""
    return f"CAST({e}.kind = 'polygon' AND ({e}.ay > {f}.ay) <> ({e}.uy > {f}.ay) AND {f}.ax < ({e}.ux - {e}.ax) * ({f}.ay - {e}.ay) / nullif({e}.uy - {e}.ay, 0) + {e}.ax AS INT)"


CROSS = f"{_turn('a', 'b.ax', 'b.ay')} * {_turn('a', 'b.ux', 'b.uy')} < 0 AND {_turn('b', 'a.ax', 'a.ay')} * {_turn('b', 'a.ux', 'a.uy')} < 0"
APART = f"least({_reach('a.ax', 'a.ay', 'b')}, {_reach('a.ux', 'a.uy', 'b')}, {_reach('b.ax', 'b.ay', 'a')}, {_reach('b.ux', 'b.uy', 'a')})"
step(
    "shape_dist",
    f"""SELECT ka, kb, CASE WHEN rays_a % 2 = 1 OR rays_b % 2 = 1 THEN CAST(0 AS DOUBLE) ELSE d END dist FROM (SELECT a.k ka, b.k kb, min(CASE WHEN {CROSS} THEN CAST(0 AS DOUBLE) ELSE {APART} END) d,
    coalesce(sum({_ray('a', 'b')}) FILTER (b.no = 0), 0) rays_a, coalesce(sum({_ray('b', 'a')}) FILTER (a.no = 0), 0) rays_b
    FROM edges_ a JOIN edges_ b ON a.k < b.k AND abs(a.ax - b.ax) <= 1700 AND abs(a.ay - b.ay) <= 1700 GROUP BY 1, 2)""",
)
compare(
    "sh_",
    pairs=f"""SELECT {ENDS}, CASE WHEN a.object_id = b.object_id THEN CAST(0 AS DOUBLE) ELSE s.dist END dist FROM idents a JOIN idents b ON {BEFORE} LEFT JOIN shape_dist s ON s.ka = a.object_id AND s.kb = b.object_id
    WHERE a.object_id = b.object_id OR s.dist <= 1000""",
)
repair("sh_", "sh_removal", "sh_scored")

# -- the tree of nations and regions, at a radius far below the size of its areas ------------------------
step(
    "ad_town",
    """SELECT id k, nk area, CAST((nk % 5) * 50000 + (key % 30) * 20 AS DOUBLE) x, CAST((nk // 5) * 50000 + (key % 17) * 20 AS DOUBLE) y, nm FROM (
    SELECT s_suppkey id, s_suppkey key, s_name nm, s_nationkey nk FROM supplier UNION ALL SELECT c_custkey + 10000000000, c_custkey, c_name, c_nationkey FROM customer)""",
)
step("ad_areas", "SELECT n_nationkey a, n_name nm FROM nation")
step("ad_grouped", "SELECT n_regionkey g, n_nationkey a FROM nation")
step(
    "ad_idents",
    """SELECT k || '|' || label i, k object_id, label, 'name' tag_key, inherited, owner_id, false is_alt, x, y, area + 1000000000 area_id, 'R' || (area + 1000000000) cluster0 FROM (
    SELECT k, nm label, false inherited, k owner_id, x, y, area FROM ad_town UNION ALL SELECT t.k, a.nm, true, a.a + 1000000000, t.x, t.y, t.area FROM ad_town t JOIN ad_areas a ON a.a = t.area WHERE a.nm <> t.nm)""",
)
compare("ad_", "ad_idents", 30)
repair("ad_", "ad_removal", "ad_scored", 6, town="ad_town", areas="ad_areas", grouped="ad_grouped")


def sql(body: str, extra: list[tuple[str, str]] | None = None) -> str:
    """A query over the steps that it needs, directly or through others."""
    import re

    known = [*STEPS, *(extra or [])]
    wanted, text = set(), [body]
    while text:
        names = set(re.findall(r"[a-z_]+\d*", text.pop()))
        for name, part in known:
            if name in names and name not in wanted:
                wanted.add(name)
                text.append(part)
    ctes = ", ".join(f"{n} AS {'' if 'walk' in n else 'MATERIALIZED '}({s})" for n, s in known if n in wanted)
    return f"WITH RECURSIVE {ctes} {body}"
