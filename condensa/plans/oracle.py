"""The engine's results stated in plain SQL over the given tables and literal workloads, for comparison only."""

from __future__ import annotations

from ..schema import COLUMNS, PAGE_BYTES
from ..sources.workloads import AQP, EX3, EX5, FIXED, FIXED12, Spec

S0, TOL, SHARE = 0.1, 0.1, 0.10


def text(x: str) -> str:
    return "'" + x.replace("'", "''") + "'"


def lst(xs) -> str:
    return "[" + ", ".join(map(text, xs)) + "]::VARCHAR[]"


def stats_sql() -> str:
    parts = []
    for t, cols in COLUMNS.items():
        wide = sum(w for w in cols.values() if w)
        mean = " + ".join([f"{float(wide)}", *(f"coalesce(avg(strlen({c})), 0)" for c, w in cols.items() if w is None)])
        parts.append(f"SELECT '{t}' AS tbl, count(*) AS n_rows, round({mean}, 6) AS row_bytes FROM {t}")
    return f"SELECT tbl, n_rows, row_bytes, CAST(ceil(n_rows * row_bytes / {PAGE_BYTES}) AS BIGINT) AS pages FROM ({' UNION ALL '.join(parts)})"


def widths_sql() -> str:
    parts = [f"SELECT '{t}.{c}' AS col, " + (f"{float(w)}" if w else f"round(coalesce(avg(strlen({c})), 0), 6)") + f" AS width FROM {t}" + (" LIMIT 1" if w else "") for t, cols in COLUMNS.items() for c, w in cols.items()]
    return " UNION ALL ".join(f"({p})" for p in parts)


def selectivity_sql(specs) -> str:
    return " UNION ALL ".join(f"SELECT CAST({s.stmt_id} AS BIGINT) AS stmt_id, '{t}' AS tbl, '{c}' AS col, sum(CASE WHEN {cond} THEN 1 ELSE 0 END) / count(*) AS sel FROM {t}" for s in specs for t, c, cond in s.preds)


def prelude(specs: tuple[Spec, ...] = FIXED, *, split: bool = True, strict: bool = False, width: bool = False) -> str:
    """Common table expressions up to ``pair`` (src, dst, the four terms, d) and ``wpair`` (with the weighted distance)."""
    stmt = ", ".join(
        f"(CAST({s.stmt_id} AS BIGINT), CAST({float(s.weight)} AS DOUBLE), {text(s.kind)}, {text(s.target)}, {text(','.join(sorted(s.set_cols)))}, {str(s.has_query).lower()}, "
        f"{text(','.join(sorted(s.tables)))}, {text(','.join(sorted(s.joins)))}, {lst(sorted(s.reqd))}, {lst(sorted(s.gb))}, {lst(s.ob)})"
        for s in specs
    )
    stab = ", ".join(f"(CAST({s.stmt_id} AS BIGINT), '{t}')" for s in specs for t in s.tables)
    source = "FROM tab t WHERE t.stmt_id = s.stmt_id" if split else ""
    bits = "|| '|' || coalesce(string_agg(CASE WHEN n > 0 AND joint <= " + str(S0) + " THEN '1' ELSE '0' END, '' ORDER BY tbl), '')" if split else ""
    other = "coalesce(x.sel, 1)"
    if strict:
        other = "CASE WHEN r.rn < coalesce(g.gap, 1000000) THEN coalesce(x.sel, 1) ELSE 1 END"
    gap = "LEFT JOIN (SELECT p.src, p.dst, r.tbl, min(r.rn) AS gap FROM near p JOIN ranked r ON r.stmt_id = p.dst LEFT JOIN ranked x ON x.stmt_id = p.src AND x.tbl = r.tbl AND x.col = r.col WHERE x.col IS NULL GROUP BY ALL) g ON g.src = p.src AND g.dst = p.dst AND g.tbl = t.tbl" if strict else ""
    reqd = "CASE WHEN list_has_all(b.reqd, a.reqd) THEN 0.0 ELSE 1.0 END"
    if width:
        reqd = "greatest(0, CASE WHEN list_has_all(b.reqd, a.reqd) THEN (b.w - a.w) / t.row_bytes ELSE 1 - a.w / t.row_bytes END)"
    return f"""WITH RECURSIVE stmt(stmt_id, weight, kind, target, set_cols, has_query, tables, joins, reqd, gb, ob) AS (VALUES {stmt}),
stab(stmt_id, tbl) AS (VALUES {stab}),
tstats AS MATERIALIZED ({stats_sql()}),
wid AS MATERIALIZED ({widths_sql()}),
pred_sel AS MATERIALIZED ({selectivity_sql(specs)}),
ranked AS MATERIALIZED (SELECT s.stmt_id, s.tbl, s.col, greatest(s.sel, 1.0 / t.n_rows) AS sel, row_number() OVER (PARTITION BY s.stmt_id, s.tbl ORDER BY greatest(s.sel, 1.0 / t.n_rows), s.col) AS rn
  FROM pred_sel s JOIN tstats t USING (tbl) WHERE s.sel < 1),
tab AS MATERIALIZED (SELECT s.stmt_id, s.tbl, greatest(1, t.pages) AS pages, t.n_rows, t.row_bytes, coalesce(product(r.sel), 1) AS joint, count(r.col) AS n
  FROM stab s JOIN tstats t USING (tbl) LEFT JOIN ranked r ON r.stmt_id = s.stmt_id AND r.tbl = s.tbl GROUP BY ALL),
tneeds AS MATERIALIZED (SELECT t.stmt_id, t.tbl, list_filter(s.reqd, lambda c: split_part(c, '.', 1) = t.tbl) AS reqd,
  coalesce((SELECT sum(w.width) FROM wid w WHERE list_contains(s.reqd, w.col) AND split_part(w.col, '.', 1) = t.tbl), 0) AS w FROM tab t JOIN stmt s USING (stmt_id)),
cost AS MATERIALIZED (SELECT stmt_id, greatest(1, sum(pages))::DOUBLE AS cost0, sum(pages * joint) AS sorting FROM tab GROUP BY 1),
feat AS MATERIALIZED (SELECT s.*, c.cost0, c.sorting, CASE WHEN s.target = '' THEN 0.0 WHEN NOT s.has_query THEN 1.0 ELSE (SELECT max(t.n_rows * t.joint) FROM tab t WHERE t.stmt_id = s.stmt_id AND t.tbl = s.target) END AS touched,
  (SELECT concat(s.kind, '|', s.target, '|', s.set_cols, '|', s.has_query::VARCHAR, '|', s.tables, '|', s.joins) {bits} {source}) AS sig FROM stmt s JOIN cost c USING (stmt_id)),
near AS MATERIALIZED (SELECT i.stmt_id AS src, j.stmt_id AS dst FROM feat i JOIN feat j USING (sig)),
depth AS (SELECT unnest(range(1, 9)) AS p),
gaps AS MATERIALIZED (SELECT p.src, p.dst, t.tbl, t.pages, d.p, (SELECT coalesce(product(o.sel), 1) FROM ranked o WHERE o.stmt_id = p.src AND o.tbl = t.tbl AND o.rn <= d.p) AS own,
    coalesce(product({other}), 1) AS oth
  FROM near p JOIN tab t ON t.stmt_id = p.src JOIN tab u ON u.stmt_id = p.dst AND u.tbl = t.tbl JOIN depth d ON d.p <= least(8, greatest(t.n, u.n, 1))
  LEFT JOIN ranked r ON r.stmt_id = p.dst AND r.tbl = t.tbl AND r.rn <= d.p LEFT JOIN ranked x ON x.stmt_id = p.src AND x.tbl = t.tbl AND x.col = r.col {gap}
  GROUP BY p.src, p.dst, t.tbl, t.pages, d.p),
sel_term AS (SELECT src, dst, sum(pages * share) / greatest(sum(pages), 1) AS x FROM (SELECT src, dst, tbl, pages, greatest(0, max(oth - own)) AS share FROM gaps GROUP BY ALL) GROUP BY ALL),
reqd_term AS (SELECT p.src, p.dst, sum(t.pages * {reqd}) / greatest(sum(t.pages), 1) AS x
  FROM near p JOIN tab t ON t.stmt_id = p.src JOIN tneeds a ON a.stmt_id = p.src AND a.tbl = t.tbl JOIN tneeds b ON b.stmt_id = p.dst AND b.tbl = t.tbl GROUP BY ALL),
full_share AS (SELECT p.src, p.dst, sum(t.pages * (1 - coalesce((SELECT product(coalesce(x.sel, 1)) FROM ranked r LEFT JOIN ranked x ON x.stmt_id = p.src AND x.tbl = r.tbl AND x.col = r.col WHERE r.stmt_id = p.dst AND r.tbl = t.tbl), 1))) AS saved
  FROM near p JOIN tab t ON t.stmt_id = p.src GROUP BY ALL),
ben AS MATERIALIZED (SELECT f.src, f.dst, f.saved + CASE WHEN len(i.ob) > 0 AND j.ob[1:len(i.ob)] = i.ob THEN i.sorting ELSE 0 END + CASE WHEN len(i.gb) > 0 AND list_has_all(j.gb, i.gb) THEN i.sorting ELSE 0 END AS a
  FROM full_share f JOIN feat i ON i.stmt_id = f.src JOIN feat j ON j.stmt_id = f.dst),
terms AS MATERIALIZED (SELECT p.src, p.dst, i.weight, round(i.cost0 * s.x, 6) AS d_sel, round(i.cost0 * q.x, 6) AS d_reqd,
    CASE WHEN list_has_all(j.gb, i.gb) THEN 0.0 ELSE i.cost0 END AS d_gb, CASE WHEN len(i.ob) = 0 OR j.ob[1:len(i.ob)] = i.ob THEN 0.0 ELSE i.cost0 END AS d_ob,
    i.kind <> 'SELECT' AND i.has_query AS mixed, NOT i.has_query AND NOT j.has_query AS pure, i.touched / greatest(j.touched, 1e-9) AS ratio,
    (SELECT CASE WHEN o.a > 0 THEN b.a / o.a ELSE 1 END FROM ben b JOIN ben o ON o.src = p.dst AND o.dst = p.dst WHERE b.src = p.src AND b.dst = p.dst) AS moved
  FROM near p JOIN feat i ON i.stmt_id = p.src JOIN feat j ON j.stmt_id = p.dst JOIN sel_term s ON s.src = p.src AND s.dst = p.dst JOIN reqd_term q ON q.src = p.src AND q.dst = p.dst WHERE p.src <> p.dst),
pair AS MATERIALIZED (SELECT src, dst, weight, d_sel, d_reqd, d_gb, d_ob, CASE WHEN pure THEN 0.0 ELSE round(greatest(d_sel, d_reqd, d_gb, d_ob), 6) END AS d FROM terms WHERE pure OR NOT (mixed AND abs(moved - ratio) > {TOL} * ratio)),
wpair AS MATERIALIZED (SELECT src, dst, d, round(weight * d, 6) AS wd FROM pair),
delta AS MATERIALIZED (SELECT round({SHARE} * sum(weight * cost0), 6) AS delta FROM feat)
"""


LAST = "SELECT unnest(list_concat(undecided, kept)) AS stmt_id FROM (SELECT * FROM walk ORDER BY step DESC LIMIT 1)"


def greedy_sql(specs=FIXED) -> str:
    return prelude(specs) + greedy_walk()


def greedy_walk(gone: str = "SELECT -1") -> str:
    """The literal loop as recursion over lists: undecided, kept for good, dropped. ``gone``: statements left out from the start."""
    out = f"NOT IN ({gone})"
    return f", arcs AS MATERIALIZED (SELECT list(struct_pack(s := src, t := dst, wd := wd)) AS arcs FROM wpair WHERE src {out} AND dst {out})" + f""",
walk(step, undecided, kept, dropped, total, stmt_id, action) AS (
  SELECT CAST(0 AS BIGINT), (SELECT list(stmt_id ORDER BY stmt_id) FROM stmt WHERE stmt_id {out}), []::BIGINT[], []::BIGINT[], CAST(0 AS DOUBLE), CAST(NULL AS BIGINT), 'start'
  UNION ALL
  SELECT step + 1, list_filter(undecided, lambda x: x <> best.id), CASE WHEN fits THEN kept ELSE list_append(kept, best.id) END, CASE WHEN fits THEN list_append(dropped, best.id) ELSE dropped END,
    CASE WHEN fits THEN after ELSE total END, best.id, CASE WHEN fits THEN 'drop' ELSE 'keep' END
  FROM (SELECT *, after < delta AS fits FROM (
    SELECT *, round(list_sum(list_transform(list_append(dropped, best.id), lambda i: coalesce(list_min(list_transform(list_filter(arcs, lambda a: a.s = i AND NOT list_contains(list_append(dropped, best.id), a.t)), lambda a: a.wd)), 1e300))), 6) AS after
    FROM (SELECT *, list_min(list_filter(list_transform(undecided, lambda i: struct_pack(wd := list_min(list_transform(list_filter(arcs, lambda a: a.s = i AND NOT list_contains(dropped, a.t)), lambda a: a.wd)), id := i)), lambda c: c.wd IS NOT NULL)) AS best
      FROM walk, arcs, delta) WHERE best IS NOT NULL AND best.wd + total < delta))
)
"""


def deduplicated_sql() -> str:
    """Greedy after statements at distance zero both ways of a smaller id are gone."""
    twins = ", twins AS MATERIALIZED (SELECT DISTINCT x.src AS stmt_id FROM pair x JOIN pair y ON y.src = x.dst AND y.dst = x.src WHERE x.d = 0 AND y.d = 0 AND x.dst < x.src)"
    return prelude() + twins + greedy_walk("SELECT stmt_id FROM twins") + LAST


def aqp_kept_sql(average: float = 0.1) -> str:
    """Greedy over the distances of the sampling task; weights are added."""
    rows = ", ".join(f"(CAST({x.stmt_id} AS BIGINT), CAST({float(x.weight)} AS DOUBLE))" for x in AQP)
    return f"""WITH RECURSIVE stmt(stmt_id, weight) AS (VALUES {rows}), pair AS MATERIALIZED ({diff_sql()} UNION ALL {group_dist_sql()}),
wpair AS MATERIALIZED (SELECT src, dst, d, round(weight * d, 6) AS wd FROM pair JOIN stmt ON stmt_id = src), delta AS MATERIALIZED (SELECT CAST(round({average} * sum(weight), 6) AS DOUBLE) AS delta FROM stmt)
{greedy_walk()}, keep(k) AS MATERIALIZED ({LAST}), asg AS (SELECT p.src, arg_min(p.dst, (p.d, p.dst)) AS dst FROM pair p JOIN keep ON k = p.dst WHERE p.src NOT IN (SELECT k FROM keep) GROUP BY p.src)
SELECT s.stmt_id, s.weight, round(s.weight + coalesce(sum(i.weight), 0), 6) AS weight_adj, count(i.weight) AS n_absorbed FROM stmt s JOIN keep ON k = s.stmt_id LEFT JOIN asg a ON a.dst = s.stmt_id LEFT JOIN stmt i ON i.stmt_id = a.src GROUP BY s.stmt_id, s.weight"""


def progressive_sql(kind: str, specs=FIXED, f0: float = 0.05, m: float = 1.5, seed: int = 1) -> str:
    """The first of the growing samples that meets the limit, else all."""
    shares = [f0]
    while shares[-1] < 1:
        shares.append(shares[-1] * m)
    by = "PARTITION BY sig " if kind == "stratified" else ""
    grown = ", ".join(f"({n}, CAST('{min(1.0, f)!r}' AS DOUBLE))" for n, f in enumerate(shares, 1))
    return prelude(specs) + f""", ranks AS MATERIALIZED (SELECT stmt_id, row_number() OVER ({by}ORDER BY md5('{seed}:' || stmt_id), stmt_id) AS place, count(*) OVER ({by}) AS n FROM feat), grown(step, f) AS (VALUES {grown}),
held AS MATERIALIZED (SELECT g.step, r.stmt_id FROM grown g JOIN ranks r ON r.place <= greatest(1, ceil(r.n * g.f))),
reach AS MATERIALIZED (SELECT h.step, p.src, min(p.d) AS d FROM held h JOIN pair p ON p.dst = h.stmt_id GROUP BY ALL),
losses AS (SELECT g.step, count(*) FILTER (h.stmt_id IS NULL AND r.d IS NULL) AS lost, round(coalesce(sum(f.weight * r.d) FILTER (h.stmt_id IS NULL), 0), 6) AS loss
  FROM grown g CROSS JOIN feat f LEFT JOIN held h ON h.step = g.step AND h.stmt_id = f.stmt_id LEFT JOIN reach r ON r.step = g.step AND r.src = f.stmt_id GROUP BY g.step)
SELECT stmt_id FROM held WHERE step = (SELECT min(step) FROM losses WHERE step = {len(shares)} OR (lost = 0 AND loss < (SELECT delta FROM delta)))"""


#: Rounds written out below; later ones repeat the last where clusters have settled by then.
ROUNDS = 8


def medoid_ctes(ranked: str, sizes: str, weighted: bool = False) -> str:
    """After the prelude: for every size at once the rounds from ranked seeds (stmt_id, place): ``s`` are seeds and ``c`` clusters of a round."""
    mass = "p.weight * p.d" if weighted else "p.d"
    out = f", rk AS MATERIALIZED ({ranked}), sizes(k) AS MATERIALIZED ({sizes}), s1 AS MATERIALIZED (SELECT k, stmt_id FROM sizes JOIN rk ON place <= k)"
    for r in range(1, ROUNDS + 1):
        out += f""",
c{r} AS MATERIALIZED (SELECT k, stmt_id, arg_min(seed, (d, seed)) AS seed, greatest(min(d), 0) AS d FROM (SELECT s.k, p.src AS stmt_id, p.dst AS seed, p.d FROM pair p JOIN s{r} s ON s.stmt_id = p.dst UNION ALL SELECT k, stmt_id, stmt_id, -1 FROM s{r}) GROUP BY k, stmt_id),
s{r + 1} AS MATERIALIZED (SELECT b.k, arg_min(b.stmt_id, (CASE WHEN coalesce(u.n, 0) < h.others THEN 1 ELSE 0 END, coalesce(u.s, 0), b.stmt_id)) AS stmt_id
  FROM c{r} b JOIN (SELECT k, seed, count(*) - 1 AS others FROM c{r} GROUP BY ALL) h ON h.k = b.k AND h.seed = b.seed
  LEFT JOIN (SELECT a.k, a.seed, p.dst, count(*) AS n, round(sum({mass}), 6) AS s FROM pair p JOIN c{r} a ON a.stmt_id = p.src JOIN c{r} z ON z.k = a.k AND z.stmt_id = p.dst AND z.seed = a.seed GROUP BY ALL) u ON u.k = b.k AND u.seed = b.seed AND u.dst = b.stmt_id
  GROUP BY b.k, b.seed)"""
    return out


def hashed_seeds(by_signature: bool = True, seed: int = 1) -> str:
    first = f"CASE WHEN row_number() OVER (PARTITION BY sig ORDER BY md5('{seed}:' || stmt_id), stmt_id) = 1 THEN 0 ELSE 1 END" if by_signature else "0"
    return f"SELECT stmt_id, row_number() OVER (ORDER BY late, md5('{seed}:' || stmt_id), stmt_id) AS place FROM (SELECT stmt_id, {first} AS late FROM feat)"


def bisected(ranked: str, otherwise: str = "SELECT stmt_id FROM feat", weighted: bool = False) -> str:
    """After the prelude: the medoids of the least size that bisection finds feasible."""
    sizes = "SELECT unnest(range((SELECT count(DISTINCT sig) FROM feat), (SELECT count(*) FROM rk) + 1))"
    return medoid_ctes(ranked, sizes, weighted) + f""",
tried AS MATERIALIZED (SELECT c.k, count(*) = (SELECT count(*) FROM feat) AND round(sum(f.weight * c.d), 6) < (SELECT delta FROM delta) AS ok FROM c{ROUNDS} c JOIN feat f USING (stmt_id) GROUP BY c.k),
halves(lo, hi, best) AS (SELECT min(k), max(k), CAST(NULL AS BIGINT) FROM sizes UNION ALL SELECT CASE WHEN t.ok THEN h.lo ELSE t.k + 1 END, CASE WHEN t.ok THEN t.k - 1 ELSE h.hi END, CASE WHEN t.ok THEN t.k ELSE h.best END
  FROM halves h JOIN tried t ON t.k = (h.lo + h.hi) // 2 WHERE h.lo <= h.hi),
least_size AS MATERIALIZED (SELECT best FROM halves ORDER BY hi - lo LIMIT 1)
SELECT stmt_id FROM s{ROUNDS} WHERE k = (SELECT best FROM least_size) UNION ALL SELECT stmt_id FROM ({otherwise}) WHERE (SELECT best FROM least_size) IS NULL"""


def hybrid_sql(specs=FIXED) -> str:
    """Bisection from the greedy result; that result where no smaller set is feasible."""
    ranked = "SELECT stmt_id, row_number() OVER (ORDER BY own, stmt_id) AS place FROM (SELECT f.stmt_id, row_number() OVER (PARTITION BY f.sig ORDER BY f.stmt_id) AS own FROM feat f JOIN keep ON k = f.stmt_id)"
    return greedy_sql(specs) + f", keep(k) AS MATERIALIZED ({LAST})" + bisected(ranked, "SELECT k AS stmt_id FROM keep")


def gap_sql() -> str:
    found = {"greedy": greedy_sql(FIXED12) + LAST, "medoid": prelude(FIXED12) + bisected(hashed_seeds()), "hybrid": hybrid_sql(FIXED12), "stratified": progressive_sql("stratified", FIXED12), "uniform": progressive_sql("uniform", FIXED12)}
    each = " UNION ALL ".join(f"SELECT '{name}' AS search, (SELECT count(*) FROM ({sql})) AS k" for name, sql in found.items())
    return f"SELECT search, k, optimum, k - optimum AS gap FROM ({each}), (SELECT k AS optimum FROM ({exact_sql()}))"


def advisor_ctes() -> str:
    """After the prelude: ``cand`` (candidate indexes), ``opt`` (scan and index costs of each query and table), ``paid`` and ``alone``."""
    bare = lambda x: f"list_transform(list_filter({x}, lambda c: split_part(c, '.', 1) = t.tbl), lambda c: split_part(c, '.', 2))"
    return f""", cols AS MATERIALIZED (SELECT t.stmt_id, t.tbl, t.pages, t.row_bytes, coalesce((SELECT list(r.col ORDER BY r.rn) FROM ranked r WHERE r.stmt_id = t.stmt_id AND r.tbl = t.tbl), []::VARCHAR[]) AS f,
  {bare('s.reqd')} AS rq, {bare('s.gb')} AS g, {bare('s.ob')} AS o, len(s.gb) AS n_g, len(s.ob) AS n_o, s.gb[1] AS g1, s.ob[1] AS o1, s.kind, s.weight, c.sorting FROM tab t JOIN stmt s USING (stmt_id) JOIN cost c USING (stmt_id)),
keyed AS (SELECT tbl, pages, row_bytes, unnest([f[1:2], o, g]) AS ks, list_sort(list_distinct(list_concat(list_concat(rq, g), list_concat(o, f)))) AS needs FROM cols WHERE kind = 'SELECT'),
covers AS (SELECT tbl, ks, list_filter(needs, lambda c: NOT list_contains(ks, c)) AS incl, pages, row_bytes FROM keyed WHERE len(ks) > 0),
made AS (SELECT tbl, ks, incl, max(ceil(greatest(1.0, pages * least(1.0, 8.0 * (len(ks) + len(incl)) / row_bytes)))) AS pages FROM covers GROUP BY ALL),
cand AS MATERIALIZED (SELECT row_number() OVER (ORDER BY tbl, array_to_string(ks, ','), array_to_string(incl, ',')) AS index_id, tbl, ks, incl, CAST(pages AS DOUBLE) AS pages FROM made),
lead_share AS MATERIALIZED (SELECT c.stmt_id, x.index_id, coalesce(product(r.sel), 1) AS s FROM cols c JOIN cand x USING (tbl)
  LEFT JOIN ranked r ON r.stmt_id = c.stmt_id AND r.tbl = c.tbl AND list_position(x.ks, r.col) > 0 AND len(list_filter(x.ks[1:list_position(x.ks, r.col)], lambda k: NOT list_contains(c.f, k))) = 0 GROUP BY ALL),
priced AS (SELECT c.stmt_id, c.weight, c.tbl, x.index_id, c.pages, CASE WHEN len(list_filter(list_concat(list_concat(c.rq, c.g), list_concat(c.o, c.f)), lambda n: NOT list_contains(list_concat(x.ks, x.incl), n))) = 0 THEN l.s * x.pages
    ELSE l.s * x.pages + least(1.0, 4.0 * l.s) * c.pages END AS read,
  CASE WHEN len(c.o) = c.n_o AND x.ks[1:greatest(len(c.o), 1)] = c.o THEN 0.0 WHEN c.n_o > 0 AND split_part(c.o1, '.', 1) = c.tbl THEN c.sorting ELSE 0.0 END
  + CASE WHEN len(c.g) = c.n_g AND list_sort(x.ks[1:greatest(len(c.g), 1)]) = list_sort(c.g) THEN 0.0 WHEN c.n_g > 0 AND split_part(c.g1, '.', 1) = c.tbl THEN c.sorting ELSE 0.0 END AS sorts
  FROM cols c JOIN cand x USING (tbl) JOIN lead_share l ON l.stmt_id = c.stmt_id AND l.index_id = x.index_id WHERE c.kind = 'SELECT'),
scans AS MATERIALIZED (SELECT stmt_id, weight, tbl, round(pages + CASE WHEN kind = 'SELECT' AND n_o > 0 AND split_part(o1, '.', 1) = tbl THEN sorting ELSE 0.0 END + CASE WHEN kind = 'SELECT' AND n_g > 0 AND split_part(g1, '.', 1) = tbl THEN sorting ELSE 0.0 END, 6) AS scan FROM cols),
opt AS MATERIALIZED (SELECT stmt_id, weight, tbl, index_id, round(greatest(1.0, read) + sorts, 6) AS cost FROM priced),
paid AS MATERIALIZED (SELECT f.stmt_id, f.weight, x.index_id, least(f.touched, x.pages) AS paid FROM feat f JOIN cand x ON x.tbl = f.target WHERE f.target <> ''),
alone AS MATERIALIZED (SELECT x.index_id, x.tbl, x.pages, round(coalesce((SELECT sum(o.weight * greatest(0, s.scan - o.cost)) FROM opt o JOIN scans s ON s.stmt_id = o.stmt_id AND s.tbl = o.tbl WHERE o.index_id = x.index_id), 0)
  - coalesce((SELECT sum(p.weight * p.paid) FROM paid p WHERE p.index_id = x.index_id), 0), 6) AS benefit FROM cand x)
"""


def cost_sql(chosen: str = "SELECT index_id FROM cand") -> str:
    """Cost of every statement without indexes and with those chosen."""
    return prelude() + advisor_ctes() + f""", used AS (SELECT index_id FROM ({chosen})),
best AS (SELECT s.stmt_id, s.scan, least(s.scan, coalesce((SELECT min(o.cost) FROM opt o WHERE o.stmt_id = s.stmt_id AND o.tbl = s.tbl AND o.index_id IN (SELECT index_id FROM used)), s.scan)) AS best FROM scans s)
SELECT f.stmt_id, round(greatest(1, coalesce(sum(b.scan), 1)), 6) AS cost_none, round(greatest(1, coalesce(sum(b.best), 1)) + coalesce((SELECT sum(p.paid) FROM paid p WHERE p.stmt_id = f.stmt_id AND p.index_id IN (SELECT index_id FROM used)), 0), 6) AS cost_with
FROM feat f LEFT JOIN best b USING (stmt_id) GROUP BY f.stmt_id"""


def density_sql(budget: float) -> str:
    return prelude() + advisor_ctes() + f"""SELECT x.index_id, x.tbl, array_to_string(x.ks, ',') AS cols, array_to_string(x.incl, ',') AS incl, x.pages FROM cand x
JOIN (SELECT index_id, sum(pages) OVER (ORDER BY round(benefit / pages, 6) DESC, index_id ROWS UNBOUNDED PRECEDING) AS used FROM alone WHERE benefit > 0) USING (index_id) WHERE used <= {budget}"""


def advise_sql(budget: float) -> str:
    """The first advisor as recursion: at each step the fitting index with the greatest further net benefit."""
    return prelude() + advisor_ctes() + f""", rows AS MATERIALIZED (SELECT list(struct_pack(w := s.weight, scan := s.scan, xs := coalesce(z.xs, []))) AS rows FROM scans s
  LEFT JOIN (SELECT stmt_id, tbl, list(struct_pack(i := index_id, c := cost)) AS xs FROM opt GROUP BY ALL) z ON z.stmt_id = s.stmt_id AND z.tbl = s.tbl),
every AS MATERIALIZED (SELECT list(struct_pack(i := x.index_id, pages := x.pages, paid := coalesce((SELECT sum(p.weight * p.paid) FROM paid p WHERE p.index_id = x.index_id), 0)) ORDER BY x.index_id) AS every FROM cand x),
pick(chosen, pages, n) AS (SELECT []::BIGINT[], CAST(0 AS DOUBLE), 0 UNION ALL
  SELECT list_append(chosen, best.i), pages + best.pages, n + 1 FROM (SELECT *, list_sort(list_filter(list_transform(list_filter(every, lambda e: NOT list_contains(chosen, e.i) AND pages + e.pages <= {budget}),
      lambda e: struct_pack(minus := -round(list_sum(list_transform(now, lambda r: r.w * greatest(0, r.now - coalesce(list_min(list_transform(list_filter(r.xs, lambda x: x.i = e.i), lambda x: x.c)), r.now)))) - e.paid, 6), i := e.i, pages := e.pages)), lambda e: e.minus < 0))[1] AS best
    FROM (SELECT *, list_transform(rows, lambda r: struct_pack(w := r.w, xs := r.xs, now := least(r.scan, coalesce(list_min(list_transform(list_filter(r.xs, lambda x: list_contains(chosen, x.i)), lambda x: x.c)), r.scan)))) AS now FROM pick, rows, every)) WHERE best IS NOT NULL)
SELECT x.index_id, x.tbl, array_to_string(x.ks, ',') AS cols, array_to_string(x.incl, ',') AS incl, x.pages FROM cand x WHERE list_contains((SELECT chosen FROM pick ORDER BY n DESC LIMIT 1), x.index_id)"""


def kept_ids(ids) -> str:
    return ", ".join(f"({i})" for i in ids)


def fixed_kept() -> list[int]:
    """A kept set for loss queries: per kind of statement one or more, fixed by hand."""
    return [2, 4, 6, 8, 10, 12, 14, 16, 18, 20, 22, 24, 26, 28, 29, 30]


def loss_sql(linkage: str) -> str:
    kept = f"keep(k) AS (VALUES {kept_ids(fixed_kept())})"
    if linkage == "min":
        each = "SELECT f.stmt_id, f.weight, (SELECT min(p.d) FROM pair p JOIN keep ON keep.k = p.dst WHERE p.src = f.stmt_id) AS d FROM feat f WHERE f.stmt_id NOT IN (SELECT k FROM keep)"
    else:
        fn = "max" if linkage == "max" else "avg"
        each = f"""SELECT f.stmt_id, f.weight, CASE WHEN a.n = h.n THEN a.d END AS d FROM feat f LEFT JOIN (SELECT sig, count(*) AS n FROM feat JOIN keep ON k = stmt_id GROUP BY sig) h ON h.sig = f.sig
          LEFT JOIN (SELECT src, {fn}(d) AS d, count(*) AS n FROM pair JOIN keep ON k = dst GROUP BY src) a ON a.src = f.stmt_id WHERE f.stmt_id NOT IN (SELECT k FROM keep)"""
    return prelude() + f", {kept}, each_one AS ({each}) SELECT '{linkage}' AS linkage, (SELECT delta FROM delta) AS delta, CASE WHEN count(*) = count(d) THEN round(sum(weight * d), 6) END AS loss, CASE WHEN count(*) = count(d) THEN sum(weight * d) < (SELECT delta FROM delta) ELSE false END AS feasible FROM each_one"


def assignment_ctes(kept=None) -> str:
    return f""", keep(k) AS (VALUES {kept_ids(kept or fixed_kept())}),
asg AS MATERIALIZED (SELECT p.src, arg_min(p.dst, (p.d, p.dst)) AS dst, min(p.d) AS d FROM pair p JOIN keep ON keep.k = p.dst WHERE p.src NOT IN (SELECT k FROM keep) GROUP BY p.src)"""


def weights_sql(mode: str, specs=FIXED, kept=None) -> str:
    part = {"none": "0.0", "add": "1.0", "benefit": "coalesce((SELECT CASE WHEN round(o.a, 6) > 0 THEN round(b.a, 6) / round(o.a, 6) ELSE 1 END FROM ben b JOIN ben o ON o.src = z.dst AND o.dst = z.dst WHERE b.src = z.src AND b.dst = z.dst), 1)"}[mode]
    return prelude(specs) + assignment_ctes(kept) + f""" SELECT f.stmt_id, f.weight, round(f.weight + coalesce(sum(m.part), 0), 6) AS weight_adj, count(m.part) AS n_absorbed
FROM feat f JOIN keep ON keep.k = f.stmt_id LEFT JOIN (SELECT z.dst, i.weight * {part} AS part FROM asg z JOIN feat i ON i.stmt_id = z.src) m ON m.dst = f.stmt_id GROUP BY f.stmt_id, f.weight"""


def exact_sql() -> str:
    n = len(FIXED12)
    return prelude(FIXED12) + f""", bits AS (SELECT stmt_id, row_number() OVER (ORDER BY stmt_id) - 1 AS b, weight FROM stmt),
masks AS (SELECT unnest(range(1, {1 << n})) AS mask),
near_kept AS (SELECT m.mask, s.stmt_id, s.weight, (m.mask >> s.b) & 1 AS has, min(p.d) AS d FROM masks m CROSS JOIN bits s
  LEFT JOIN pair p ON p.src = s.stmt_id AND (m.mask >> (SELECT b FROM bits t WHERE t.stmt_id = p.dst)) & 1 = 1 GROUP BY ALL),
tried AS (SELECT mask, sum(has) AS k, round(sum(CASE WHEN has = 1 THEN 0 ELSE weight * coalesce(d, 1e300) END), 6) AS loss, list(stmt_id ORDER BY stmt_id) FILTER (has = 1) AS ids FROM near_kept GROUP BY mask)
SELECT CAST(k AS BIGINT) AS k, loss, list_aggregate(list_transform(ids, lambda x: x::VARCHAR), 'string_agg', ',') AS kept FROM tried WHERE loss < (SELECT delta FROM delta) ORDER BY k, loss, ids LIMIT 1"""


def sample_sql(kind: str, fraction: float = 0.3, seed: int = 1) -> str:
    by = "PARTITION BY sig " if kind == "stratified" else ""
    return prelude() + f" SELECT stmt_id FROM (SELECT stmt_id, row_number() OVER ({by}ORDER BY md5('{seed}:' || stmt_id), stmt_id) AS place, count(*) OVER ({by}) AS n FROM feat) WHERE place <= greatest(1, ceil(n * {fraction}))"


def medoid_round_sql(k: int, seed: int = 1) -> str:
    """Seeds by signature and hash, one assignment, one re-centring, and the assignment to the new centres."""
    assign = lambda seeds: f"""(SELECT stmt_id, arg_min(seed, (d, seed)) AS seed FROM (SELECT p.src AS stmt_id, p.dst AS seed, p.d FROM pair p JOIN {seeds} s ON s.stmt_id = p.dst UNION ALL SELECT stmt_id, stmt_id, -1 FROM {seeds}) GROUP BY stmt_id)"""
    return prelude() + f""", rk AS (SELECT stmt_id, row_number() OVER (PARTITION BY sig ORDER BY md5('{seed}:' || stmt_id), stmt_id) = 1 AS f, md5('{seed}:' || stmt_id) AS r FROM feat),
seeds AS MATERIALIZED (SELECT stmt_id FROM rk ORDER BY f DESC, r, stmt_id LIMIT {k}), cl AS MATERIALIZED {assign('seeds')},
held AS MATERIALIZED (SELECT seed, count(*) - 1 AS others FROM cl GROUP BY seed),
sums AS MATERIALIZED (SELECT a.seed, p.dst, count(*) AS n, round(sum(p.d), 6) AS s FROM pair p JOIN cl a ON a.stmt_id = p.src JOIN cl b ON b.stmt_id = p.dst AND b.seed = a.seed GROUP BY ALL),
centre AS MATERIALIZED (SELECT b.seed, arg_min(b.stmt_id, (CASE WHEN coalesce(u.n, 0) < h.others THEN 1 ELSE 0 END, coalesce(u.s, 0), b.stmt_id)) AS stmt_id FROM cl b JOIN held h ON h.seed = b.seed LEFT JOIN sums u ON u.seed = b.seed AND u.dst = b.stmt_id GROUP BY b.seed)
SELECT stmt_id, seed FROM {assign('centre')}"""


def inline_greedy_sql() -> str:
    """The loop with the dropped statement's weight moved to its nearest survivor at once."""
    return prelude(FIXED12) + """, arcs AS MATERIALIZED (SELECT list(struct_pack(s := src, t := dst, d := d)) AS arcs FROM pair),
walk(undecided, kept, dropped, total, ws) AS (
  SELECT (SELECT list(stmt_id ORDER BY stmt_id) FROM stmt), []::BIGINT[], []::BIGINT[], CAST(0 AS DOUBLE), (SELECT map_from_entries(list((stmt_id, weight))) FROM stmt)
  UNION ALL
  SELECT list_filter(undecided, lambda x: x <> best.id), CASE WHEN fits THEN kept ELSE list_append(kept, best.id) END, CASE WHEN fits THEN list_append(dropped, best.id) ELSE dropped END, CASE WHEN fits THEN after ELSE total END,
    CASE WHEN fits THEN map_from_entries(list_transform(map_entries(ws), lambda e: {'k': e.key, 'v': e.value + CASE WHEN e.key = goal.t THEN ws[best.id] ELSE 0 END})) ELSE ws END
  FROM (SELECT *, after < delta AS fits FROM (SELECT *, round(list_sum(list_transform(list_append(dropped, best.id), lambda i: coalesce(list_min(list_transform(list_filter(arcs, lambda a: a.s = i AND NOT list_contains(list_append(dropped, best.id), a.t)), lambda a: round(ws[i] * a.d, 6))), 1e300))), 6) AS after,
      list_min(list_transform(list_filter(arcs, lambda a: a.s = best.id AND NOT list_contains(dropped, a.t)), lambda a: struct_pack(d := a.d, t := a.t))) AS goal
    FROM (SELECT *, list_min(list_filter(list_transform(undecided, lambda i: struct_pack(wd := list_min(list_transform(list_filter(arcs, lambda a: a.s = i AND NOT list_contains(dropped, a.t)), lambda a: round(ws[i] * a.d, 6))), id := i)), lambda c: c.wd IS NOT NULL)) AS best FROM walk, arcs, delta)
    WHERE best IS NOT NULL AND best.wd + total < delta))
) SELECT unnest(list_concat(undecided, kept)) AS stmt_id FROM (SELECT * FROM walk ORDER BY len(undecided) LIMIT 1)"""


def ex5_sql() -> str:
    return f"""WITH s(i, c, v) AS (SELECT stmt_id, col, sel FROM ({selectivity_sql(EX5)})), a AS (SELECT *, row_number() OVER (PARTITION BY i ORDER BY v, c) AS rn FROM s), p AS (SELECT unnest([1, 2, 3]) AS p)
SELECT CAST(p AS BIGINT) AS p, round((SELECT product(x.v) FROM a y JOIN a x ON x.i = 1 AND x.c = y.c WHERE y.i = 2 AND y.rn <= p) - (SELECT product(v) FROM a WHERE i = 1 AND rn <= p), 6) AS share FROM p"""


def ex3_sql() -> str:
    return weights_sql("benefit", EX3, [2, 3])


def aqp_pure():
    return [s for s in AQP if s.preds and s.tables == ("lineitem",)]


def diff_sql() -> str:
    pure = aqp_pure()
    return " UNION ALL ".join(f"SELECT CAST({a.stmt_id} AS BIGINT) AS src, CAST({b.stmt_id} AS BIGINT) AS dst, round(CASE WHEN count(*) FILTER ({a.preds[0][2]}) = 0 THEN 0 ELSE count(*) FILTER (({a.preds[0][2]}) AND NOT ({b.preds[0][2]})) / count(*) FILTER ({a.preds[0][2]}) END, 6) AS d FROM lineitem" for a in pure for b in pure if a is not b)


def group_count_sql(sets) -> str:
    return " UNION ALL ".join(f"SELECT '{','.join(s)}' AS cols, count(*) AS n FROM (SELECT DISTINCT {', '.join(s)} FROM {t})" for t, s in sets)


def group_dist_sql() -> str:
    grouped = [s for s in AQP if s.gb]
    out = []
    for a in grouped:
        for b in grouped:
            if a is not b and a.tables == b.tables:
                common = [c for c in sorted(a.gb) if c in b.gb]
                n = lambda cols, t=a.tables[0]: f"(SELECT count(*) FROM (SELECT DISTINCT {', '.join(cols)} FROM {t}))" if cols else "1"
                out.append(f"SELECT CAST({a.stmt_id} AS BIGINT) AS src, CAST({b.stmt_id} AS BIGINT) AS dst, round(greatest(0, 1 - {n(common)} / {n(sorted(a.gb))}), 6) AS d")
    return " UNION ALL ".join(out)


def kmedian_sql(medians) -> str:
    return f"""WITH has AS MATERIALIZED (SELECT DISTINCT l_orderkey AS o, l_linenumber AS a FROM lineitem), nodes AS (SELECT DISTINCT a FROM has), m(k) AS (VALUES {kept_ids(medians)}),
g AS (SELECT x.a, y.a AS b, (SELECT count(*) FROM has h WHERE h.a = x.a) - (SELECT count(*) FROM has h JOIN has i ON i.o = h.o WHERE h.a = x.a AND i.a = y.a) AS d FROM nodes x, nodes y WHERE x.a <> y.a)
SELECT round(CAST(sum(d) AS DOUBLE), 6) AS cost FROM (SELECT a, min(d) AS d FROM g JOIN m ON m.k = g.b WHERE a NOT IN (SELECT k FROM m) GROUP BY a)"""


__all__ = ["EX3", "prelude"]
