"""DuckDB SQL for the core queries, put together from named stages.

Stages are keyed by the representative term of a class. Rounds are unrolled,
components come from recursive reachability.
"""

from __future__ import annotations

from coldom.sources.corpus import STAR, TRUTH, WORD_BREAK, Spec

SCALE = 10_000


def cells_sql(specs: tuple[Spec, ...] = STAR) -> str:
    parts = []
    for s in specs:
        source = s.tables[0] + "".join(f" JOIN {t} ON {on}" for t, on in zip(s.tables[1:], s.on))
        parts.append(f"SELECT '{s.family}/' || CAST({s.by} AS VARCHAR) AS column_id, upper(trim({s.term})) AS term FROM {source} WHERE {s.where}")
    return "SELECT DISTINCT column_id, term FROM (" + " UNION ALL ".join(parts) + ") WHERE term IS NOT NULL AND term <> ''"


def truth_sql() -> str:
    parts = [f"SELECT '{name}' AS gtd, upper(trim({term})) AS term FROM {source}" for name, source, term in TRUTH]
    return "SELECT DISTINCT gtd, term FROM (" + " UNION ALL ".join(parts) + ") WHERE term IS NOT NULL AND term <> ''"


def words_sql() -> str:
    return f"SELECT DISTINCT 'words/' || lang || '/' || source AS column_id, term FROM (SELECT lang, source, unnest(regexp_split_to_array(lower(text), '{WORD_BREAK}')) AS term FROM documents) WHERE term <> ''"


class Plan:
    """Named stages in order, then one query over them."""

    def __init__(self, cells: str | None = None):
        self.stages: list[tuple[str, str]] = [("cells", cells or cells_sql())]

    def add(self, name: str, sql: str) -> Plan:
        self.stages.append((name, sql))
        return self

    def query(self, sql: str) -> str:
        inner = ",\n".join(f"{n} AS {'' if '(' in n else 'MATERIALIZED '}({q})" for n, q in self.stages)
        return f"WITH RECURSIVE {inner}\n{sql}"


def classes(plan: Plan | None = None) -> Plan:
    p = plan or Plan()
    p.add("tc", "SELECT term, list_sort(list(column_id)) AS cols, count(*) AS n_cols FROM cells GROUP BY term")
    p.add("eqt", "SELECT term, n_cols, min(term) OVER (PARTITION BY cols) AS rep FROM tc")
    p.add("eqs", "SELECT rep, count(*) AS n_terms, min(n_cols) AS n_cols FROM eqt GROUP BY rep")
    return p.add("eqc", "SELECT c.column_id, e.rep, e.n_terms FROM cells c JOIN eqs e ON c.term = e.rep")


def scored(plan: Plan | None = None) -> Plan:
    p = classes(plan)
    p.add("pairs", "SELECT x.rep AS a, y.rep AS b, count(*) AS inter FROM eqc x JOIN eqc y ON x.column_id = y.column_id AND x.rep < y.rep GROUP BY 1, 2")
    return p.add("scored", "SELECT a, b, inter, x.n_cols AS na, y.n_cols AS nb, x.n_cols + y.n_cols - inter AS uni, round(inter::DOUBLE / (x.n_cols + y.n_cols - inter), 12) AS sim FROM pairs JOIN eqs x ON a = x.rep JOIN eqs y ON b = y.rep")


def signatures(plan: Plan | None = None) -> Plan:
    p = scored(plan)
    p.add("sig", "SELECT s.eq, s.nbr, s.sim, e.n_terms AS nbr_terms FROM (SELECT a AS eq, b AS nbr, sim FROM scored UNION ALL SELECT b, a, sim FROM scored) s JOIN eqs e ON s.nbr = e.rep UNION ALL SELECT rep, rep, 1.0, n_terms - 1 FROM eqs WHERE n_terms > 1")
    p.add("lev0", "SELECT eq, sim, count(*) AS n, sum(nbr_terms)::BIGINT AS w FROM sig GROUP BY 1, 2")
    p.add("lev1", "SELECT *, round(sim - lead(sim) OVER (PARTITION BY eq ORDER BY sim DESC), 9) AS fall FROM lev0")
    p.add("lev2", "SELECT *, CASE WHEN fall > 0 AND fall >= coalesce(max(fall) OVER (PARTITION BY eq ORDER BY sim DESC ROWS BETWEEN 1 FOLLOWING AND UNBOUNDED FOLLOWING), 0) THEN 1 ELSE 0 END AS cut FROM lev1")
    p.add("lev", "SELECT eq, sim, n, w, fall, (1 + coalesce(sum(cut) OVER (PARTITION BY eq ORDER BY sim DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::INTEGER AS block_no FROM lev2")
    return p.add("blk", "SELECT s.eq, l.block_no, s.nbr, s.nbr_terms, s.sim FROM sig s JOIN lev l ON s.eq = l.eq AND s.sim = l.sim")


def kept(strategy: str, leading: str = "keep_first", min_sim: float = 0.5, plan: Plan | None = None) -> Plan:
    p = signatures(plan)
    if strategy in ("before_noise", "column_local"):
        where = "WHERE block_no >= 2" if leading == "search_from_second" else ""
        p.add("bsize", f"SELECT eq, block_no, sum(nbr_terms) AS w FROM blk {where} GROUP BY 1, 2")
        p.add("noise", "SELECT eq, min(block_no) AS noise_no FROM (SELECT *, max(w) OVER (PARTITION BY eq) AS most FROM bsize) WHERE w = most GROUP BY eq")
        end = {"keep_first": "greatest(noise_no, 2)", "literal": "noise_no", "search_from_second": "coalesce(noise_no, 2147483647)"}[leading]
        return p.add("kept", f"SELECT b.* FROM blk b LEFT JOIN noise n ON b.eq = n.eq WHERE b.block_no < {end}")
    test = {"first_block": "block_no = 1", "none": "true", "threshold": f"sim > {min_sim}"}[strategy]
    return p.add("kept", f"SELECT * FROM blk WHERE {test}")


def named(p: Plan, strategy: str, members: str, tag: str) -> str:
    """A stage with (column_id, eq, nbr) of robust signatures with respect to ``members``; returns its name."""
    if strategy != "column_local":
        p.add(f"named{tag}", f"SELECT m.column_id, k.eq, k.nbr FROM {members} m JOIN kept k ON m.rep = k.eq")
        return f"named{tag}"
    if "ksize" not in dict(p.stages):
        p.add("ksize", "SELECT eq, block_no, sum(nbr_terms) AS w FROM kept GROUP BY 1, 2")
    p.add(f"hit{tag}", f"SELECT m.column_id, k.eq, k.block_no, sum(k.nbr_terms) AS hit FROM {members} m JOIN kept k ON m.rep = k.eq JOIN {members} o ON o.column_id = m.column_id AND o.rep = k.nbr GROUP BY 1, 2, 3")
    p.add(f"rel{tag}", f"SELECT h.column_id, h.eq, h.block_no, round(h.hit::DOUBLE / s.w, 12) AS rel FROM hit{tag} h JOIN ksize s ON h.eq = s.eq AND h.block_no = s.block_no")
    order = "OVER (PARTITION BY column_id, eq ORDER BY rel DESC, block_no)"
    p.add(f"pos{tag}", f"SELECT *, row_number() {order} AS pos, round(rel - coalesce(lead(rel) {order}, 0), 9) AS fall FROM rel{tag}")
    p.add(f"stop{tag}", f"SELECT column_id, eq, min(pos) AS stop FROM (SELECT *, max(fall) OVER (PARTITION BY column_id, eq) AS most FROM pos{tag}) WHERE fall = most GROUP BY 1, 2")
    p.add(f"named{tag}", f"SELECT p.column_id, k.eq, k.nbr FROM pos{tag} p JOIN stop{tag} s ON p.column_id = s.column_id AND p.eq = s.eq AND p.pos <= s.stop JOIN kept k ON k.eq = p.eq AND k.block_no = p.block_no")
    return f"named{tag}"


def expanded(strategy: str, rounds: int | None = None, support: int = 2500, decay: int = 500, leading: str = "keep_first", min_sim: float = 0.5, plan: Plan | None = None) -> Plan:
    p = kept(strategy, leading, min_sim, plan)
    p.add("exp0", "SELECT column_id, rep, n_terms, true AS is_original, 0 AS round_added FROM eqc")
    limit = rounds if rounds is not None else -(-support // decay)
    for r in range(1, limit + 1):
        tau = support - (r - 1) * decay
        if r == 1:
            members = "exp0"
        else:
            p.add(f"front{r}", f"SELECT * FROM exp{r - 1} WHERE column_id IN (SELECT column_id FROM exp{r - 1} WHERE round_added = {r - 1})")
            members = f"front{r}"
        n = named(p, strategy, members, f"_{r}")
        p.add(f"vote{r}", f"SELECT n.column_id, n.nbr, sum(m.n_terms) AS v, sum(CASE WHEN m.is_original THEN m.n_terms ELSE 0 END) AS o FROM {n} n JOIN {members} m ON n.column_id = m.column_id AND n.eq = m.rep WHERE NOT EXISTS (SELECT 1 FROM {members} x WHERE x.column_id = n.column_id AND x.rep = n.nbr) GROUP BY 1, 2")
        p.add(f"width{r}", f"SELECT column_id, sum(n_terms) AS s, sum(CASE WHEN is_original THEN n_terms ELSE 0 END) AS so FROM {members} GROUP BY 1")
        p.add(f"exp{r}", f"SELECT * FROM exp{r - 1} UNION ALL SELECT v.column_id, v.nbr, e.n_terms, false, {r} FROM vote{r} v JOIN width{r} w ON v.column_id = w.column_id JOIN eqs e ON v.nbr = e.rep WHERE {SCALE} * v.v > {support} * w.s AND {SCALE} * v.o > {tau} * w.so")
    return p.add("expanded", f"SELECT * FROM exp{limit}")


def local(strategy: str, plan: Plan | None = None, **options) -> Plan:
    p = expanded(strategy, plan=plan, **options)
    n = named(p, strategy, "expanded", "_end")
    p.add("und", f"SELECT DISTINCT n.column_id, n.eq AS src, n.nbr AS dst FROM {n} n JOIN expanded x ON x.column_id = n.column_id AND x.rep = n.nbr WHERE n.eq <> n.nbr")
    p.add("sym", "SELECT column_id, src, dst FROM und UNION SELECT column_id, dst, src FROM und")
    p.add("reach(column_id, node, lab)", "SELECT DISTINCT column_id, src, src FROM sym UNION SELECT s.column_id, s.dst, r.lab FROM reach r JOIN sym s ON s.column_id = r.column_id AND s.src = r.node")
    p.add("lab", f"SELECT column_id, node, min(lab) AS lab FROM reach GROUP BY 1, 2 UNION ALL SELECT column_id, eq, eq FROM {n} WHERE eq = nbr AND (column_id, eq) NOT IN (SELECT column_id, src FROM sym)")
    p.add("local0", "SELECT x.column_id, l.lab, x.rep, x.n_terms, x.is_original FROM expanded x JOIN lab l ON x.column_id = l.column_id AND x.rep = l.node")
    p.add("local", "SELECT * FROM local0 WHERE (column_id, lab) IN (SELECT column_id, lab FROM local0 WHERE is_original)")
    p.add("held", "SELECT column_id, string_agg(rep, '|' ORDER BY rep) AS dom, sum(n_terms) AS w FROM local GROUP BY column_id, lab")
    p.add("doms", "SELECT dom, min(w) AS w FROM held GROUP BY dom")
    return p.add("parts", "SELECT DISTINCT h.dom, l.rep, l.n_terms FROM (SELECT column_id, lab, string_agg(rep, '|' ORDER BY rep) AS dom FROM local GROUP BY 1, 2) h JOIN local l ON h.column_id = l.column_id AND h.lab = l.lab")


def supports(p: Plan, sim_strong: int = 5000, sim_type: int = 1000) -> Plan:
    p.add("near", "SELECT x.dom, y.dom AS other, sum(x.n_terms) AS inter FROM parts x JOIN parts y ON x.rep = y.rep GROUP BY 1, 2")
    p.add("near2", "SELECT n.dom, n.other, n.inter, a.w + b.w - n.inter AS uni FROM near n JOIN doms a ON n.dom = a.dom JOIN doms b ON n.other = b.dom")
    p.add("best", f"SELECT n.dom, h.column_id, bool_or({SCALE} * n.inter > {sim_strong} * n.uni) AS s, bool_or({SCALE} * n.inter > {sim_type} * n.uni) AS t FROM near2 n JOIN held h ON n.other = h.dom GROUP BY 1, 2")
    p.add("sup", "SELECT dom, (count(*) FILTER (WHERE s) - 1)::BIGINT AS sup_strong, (count(*) FILTER (WHERE t) - 1)::BIGINT AS sup_type FROM best GROUP BY dom")
    return p.add("owned", "SELECT dom, count(DISTINCT column_id) AS n_cols FROM held GROUP BY dom")


def strong(strategy: str, share: int = 2500, sim_strong: int = 5000, sim_type: int = 1000, plan: Plan | None = None, **options) -> Plan:
    p = supports(local(strategy, plan=plan, **options), sim_strong, sim_type)
    p.add("strong", f"SELECT dom, sup_strong, sup_type FROM sup WHERE sup_type > 0 AND {SCALE} * sup_strong > {share} * sup_type")
    return p.add("domterms", "SELECT p.dom, e.term FROM parts p JOIN eqt e ON p.rep = e.rep WHERE p.dom IN (SELECT dom FROM strong)")


DESCRIBED = "SELECT t.terms, t.n_terms, o.n_cols, s.sup_strong, s.sup_type FROM strong s JOIN owned o ON s.dom = o.dom JOIN (SELECT dom, string_agg(term, '|' ORDER BY term) AS terms, count(*) AS n_terms FROM domterms GROUP BY dom) t ON s.dom = t.dom"


def scores(p: Plan, terms: str = "domterms", dom: str = "dom", truth: str | None = None) -> Plan:
    """Stage ``sc``: gtd, dom, hits, n_domain, n_gtd, f1."""
    p.add("gt", truth or truth_sql())
    p.add("ng", "SELECT gtd, count(*) AS n_gtd FROM gt GROUP BY gtd")
    p.add("nd", f"SELECT {dom} AS dom, count(*) AS n_domain FROM {terms} GROUP BY 1")
    p.add("met", f"SELECT g.gtd, t.{dom} AS dom, count(*) AS hits FROM gt g JOIN {terms} t ON g.term = t.term GROUP BY 1, 2")
    return p.add("sc", "SELECT m.gtd, m.dom, m.hits, d.n_domain, g.n_gtd, round(m.hits::DOUBLE / d.n_domain, 9) AS precision, round(m.hits::DOUBLE / g.n_gtd, 9) AS recall, round(2 * m.hits::DOUBLE / (d.n_domain + g.n_gtd), 9) AS f1 FROM met m JOIN nd d ON m.dom = d.dom JOIN ng g ON m.gtd = g.gtd")


BEST = "SELECT g.gtd, g.n_gtd, coalesce(max(s.f1), 0.0) AS best_f FROM ng g LEFT JOIN sc s ON g.gtd = s.gtd GROUP BY 1, 2"


def seeds_sql(percents: tuple[int, ...] = (), sizes: tuple[int, ...] = (), trials: int = 3, source: str = "gt") -> str:
    amounts = ", ".join([f"('{p}%', {p}, NULL::INTEGER)" for p in percents] + [f"('{k}', NULL::INTEGER, {k})" for k in sizes])
    ranked = f"SELECT *, row_number() OVER (PARTITION BY gtd, trial ORDER BY md5(term || ':' || CAST(trial AS VARCHAR)), term) AS rank, count(*) OVER (PARTITION BY gtd, trial) AS n FROM {source} CROSS JOIN range(1, {trials + 1}) r(trial)"
    return f"SELECT gtd, amount, trial::INTEGER AS trial, gtd || '/' || amount || '/' || CAST(trial AS VARCHAR) AS seed_id, term FROM ({ranked}) CROSS JOIN (VALUES {amounts}) a(amount, percent, k) WHERE rank <= coalesce(k, greatest(1, (n * percent + 50) // 100))"


LARGE = "SELECT gtd, term FROM gt WHERE gtd IN (SELECT gtd FROM gt GROUP BY 1 HAVING count(*) > 20)"


def goal_f(p: Plan, found: str, seeds: str = "sd", tag: str = "") -> Plan:
    """Stage ``goal{tag}``: gtd, amount, mean_f of ``found(seed_id, term)`` against the whole domain, over all trials."""
    p.add(f"who{tag}", f"SELECT DISTINCT seed_id, gtd, amount FROM {seeds}")
    p.add(f"hit{tag}", f"SELECT w.seed_id, count(f.term) AS n, count(g.term) AS h FROM who{tag} w LEFT JOIN {found} f ON w.seed_id = f.seed_id LEFT JOIN gt g ON g.gtd = w.gtd AND g.term = f.term GROUP BY 1")
    return p.add(f"goal{tag}", f"SELECT w.gtd, w.amount, round(avg(round(2.0 * h.h::DOUBLE / (h.n + n.n_gtd), 9)), 6) AS mean_f FROM who{tag} w JOIN hit{tag} h ON w.seed_id = h.seed_id JOIN (SELECT gtd, count(*) AS n_gtd FROM gt GROUP BY 1) n ON w.gtd = n.gtd GROUP BY 1, 2")


def growth(p: Plan, seeds: str = "sd", rounds: int = 6) -> Plan:
    """Stage ``grown(seed_id, term)``: the seed-growth baseline with its rounds unrolled; needs ``scored``, ``eqs``, ``eqt``."""
    p.add("cp", "SELECT a AS x, b AS y, sim FROM scored UNION ALL SELECT b, a, sim FROM scored UNION ALL SELECT rep, rep, 1.0 FROM eqs")
    p.add("set0", f"SELECT s.seed_id, e.rep AS y, count(*) AS n FROM {seeds} s JOIN eqt e ON s.term = e.term GROUP BY 1, 2")

    def means(name: str) -> str:
        return f"SELECT t.seed_id, t.y, t.s / z.size AS mean FROM (SELECT s.seed_id, c.y, sum(s.n * c.sim) AS s FROM {name} s JOIN cp c ON s.y = c.x GROUP BY 1, 2) t JOIN (SELECT seed_id, sum(n) AS size FROM {name} GROUP BY 1) z ON t.seed_id = z.seed_id"

    p.add("mean0", means("set0"))
    for r in range(1, rounds + 1):
        p.add(f"mean{r}", means(f"set{r - 1}"))
        p.add(f"grade{r}", f"SELECT g.*, e.n_terms FROM (SELECT coalesce(b.seed_id, o.seed_id) AS seed_id, coalesce(b.y, o.y) AS y, round(0.5::DOUBLE * coalesce(b.mean, 0) + 0.5::DOUBLE * coalesce(o.mean, 0), 9) AS g FROM mean0 b FULL JOIN mean{r} o ON b.seed_id = o.seed_id AND b.y = o.y) g JOIN eqs e ON g.y = e.rep")
        p.add(f"acc{r}", f"SELECT seed_id, g, sum(c) OVER d AS n1, sum(g * c) OVER d AS s1, sum(c) OVER w AS n, sum(g * c) OVER w AS s FROM (SELECT seed_id, g, sum(n_terms)::DOUBLE AS c FROM grade{r} GROUP BY 1, 2) WINDOW d AS (PARTITION BY seed_id ORDER BY g DESC ROWS UNBOUNDED PRECEDING), w AS (PARTITION BY seed_id)")
        p.add(f"var{r}", f"SELECT seed_id, g, coalesce(round(n1 * (n - n1) * pow(s1 / n1 - (s - s1) / nullif(n - n1, 0), 2), 6), -1) AS v FROM acc{r}")
        p.add(f"cut{r}", f"SELECT seed_id, max(g) AS cut FROM (SELECT *, max(v) OVER (PARTITION BY seed_id) AS most FROM var{r}) WHERE v = most GROUP BY 1")
        p.add(f"set{r}", f"SELECT seed_id, y, max(n) AS n FROM (SELECT g.seed_id, g.y, g.n_terms AS n FROM grade{r} g JOIN cut{r} c ON g.seed_id = c.seed_id AND g.g >= c.cut UNION ALL SELECT * FROM set0) GROUP BY 1, 2")
    return p.add("grown", f"SELECT s.seed_id, t.term FROM set{rounds} s JOIN eqs e ON s.y = e.rep AND s.n = e.n_terms JOIN eqt t ON t.rep = e.rep UNION SELECT s.seed_id, s.term FROM {seeds} s JOIN eqt t ON s.term = t.term")


def seeded(p: Plan, seeds: str, tag: str = "", by: str = "precision", inside: bool = True) -> Plan:
    """Stages hits, ranks and first ranks of seed sets ``seeds(seed_id, term)`` over ``ld(dom, term)``."""
    p.add(f"hs{tag}", f"SELECT s.seed_id, l.dom, count(*) AS hits FROM {seeds} s JOIN ld l ON s.term = l.term GROUP BY 1, 2")
    p.add(f"ns{tag}", f"SELECT seed_id, count(*) AS n_seed FROM {seeds} GROUP BY 1")
    score = {"precision": "h.hits::DOUBLE / z.size", "f1": "2 * h.hits::DOUBLE / (z.size + n.n_seed)"}[by]
    where = "" if inside else "WHERE h.hits < z.size"
    p.add(f"rk{tag}", f"SELECT h.seed_id, h.dom, row_number() OVER (PARTITION BY h.seed_id ORDER BY round({score}, 12) DESC, h.hits DESC, h.dom) AS rank FROM hs{tag} h JOIN lsize z ON h.dom = z.dom JOIN ns{tag} n ON h.seed_id = n.seed_id {where}")
    return p.add(f"fr{tag}", f"SELECT r.seed_id, l.term, min(r.rank) AS first FROM rk{tag} r JOIN ld l ON r.dom = l.dom GROUP BY 1, 2")


def curve(p: Plan, measure: str, tag: str = "") -> Plan:
    p.add(f"cu0{tag}", f"SELECT f.seed_id, f.first AS rank, count(*) AS n, count(m.term) AS h FROM fr{tag} f LEFT JOIN {measure} m ON f.seed_id = m.seed_id AND f.term = m.term GROUP BY 1, 2")
    p.add(f"nm{tag}", f"SELECT seed_id, count(*) AS n_seed FROM {measure} GROUP BY 1")
    p.add(f"cu1{tag}", f"SELECT seed_id, rank, sum(n) OVER w AS size, sum(h) OVER w AS hits FROM cu0{tag} WINDOW w AS (PARTITION BY seed_id ORDER BY rank ROWS UNBOUNDED PRECEDING)")
    return p.add(f"cu{tag}", f"SELECT c.seed_id, c.rank::INTEGER AS rank, c.size::BIGINT AS size, c.hits::BIGINT AS hits, n.n_seed, round(c.hits::DOUBLE / c.size, 9) AS precision, round(c.hits::DOUBLE / n.n_seed, 9) AS recall, round(2 * c.hits::DOUBLE / (c.size + n.n_seed), 9) AS f1 FROM cu1{tag} c JOIN nm{tag} n ON c.seed_id = n.seed_id")


def enhanced(p: Plan, tag: str = "") -> str:
    return f"SELECT f.seed_id, f.term FROM fr{tag} f JOIN (SELECT seed_id, min(rank) AS stop FROM (SELECT *, max(f1) OVER (PARTITION BY seed_id) AS top FROM cu{tag}) WHERE f1 = top GROUP BY 1) b ON f.seed_id = b.seed_id AND f.first <= b.stop"


def local_terms(strategy: str = "column_local") -> Plan:
    p = local(strategy)
    p.add("ld0", "SELECT p.dom AS reps, e.term FROM parts p JOIN eqt e ON p.rep = e.rep")
    p.add("names", "SELECT reps, string_agg(term, '|' ORDER BY term) AS dom FROM ld0 GROUP BY reps")
    p.add("ld", "SELECT n.dom, l.term FROM ld0 l JOIN names n ON l.reps = n.reps")
    p.add("lsize", "SELECT dom, count(*) AS size FROM ld GROUP BY dom")
    return p.add("gt", truth_sql())


def sweep(levels: tuple[float, ...], plan: Plan | None = None) -> Plan:
    """Stage ``cand(theta, height, dom, rep, n_terms)``."""
    p = scored(plan)
    p.add("lab0", "SELECT rep, rep AS lab, 0 AS height FROM eqs")
    parts = ["SELECT 1.0::DOUBLE AS theta, 0 AS height, rep AS lab, rep, n_terms FROM eqs WHERE n_terms > 1"]
    for k, theta in enumerate(levels, 1):
        p.add(f"ed{k}", f"SELECT a AS src, b AS dst FROM scored WHERE sim > {theta} UNION SELECT b, a FROM scored WHERE sim > {theta}")
        p.add(f"re{k}(node, lab)", f"SELECT rep, rep FROM eqs UNION SELECT e.dst, r.lab FROM re{k} r JOIN ed{k} e ON e.src = r.node")
        p.add(f"mi{k}", f"SELECT node AS rep, min(lab) AS lab FROM re{k} GROUP BY 1")
        p.add(f"up{k}", f"SELECT m.lab, count(DISTINCT l.lab) AS parts, max(l.height) AS height FROM mi{k} m JOIN lab{k - 1} l ON m.rep = l.rep GROUP BY 1")
        p.add(f"lab{k}", f"SELECT m.rep, m.lab, CASE WHEN u.parts > 1 THEN u.height + 1 ELSE u.height END AS height, u.parts > 1 AS changed FROM mi{k} m JOIN up{k} u ON m.lab = u.lab")
        parts.append(f"SELECT {theta}::DOUBLE, l.height, l.lab, l.rep, e.n_terms FROM lab{k} l JOIN eqs e ON l.rep = e.rep WHERE l.changed")
    p.add("cand0", " UNION ALL ".join(parts))
    return p.add("cand", "SELECT c.theta, c.height, c.lab || '@' || CAST(c.theta AS VARCHAR) AS cid, c.rep, c.n_terms FROM cand0 c")


def with_sizes(p: Plan) -> Plan:
    """Stages of the candidates' sizes and of the column that each resembles most (``cbest``)."""
    p.add("csize", "SELECT cid, sum(n_terms) AS w FROM cand GROUP BY 1")
    p.add("cwidth", "SELECT column_id, sum(n_terms) AS v FROM eqc GROUP BY 1")
    p.add("cmet", "SELECT c.cid, e.column_id, sum(c.n_terms) AS inter FROM cand c JOIN eqc e ON c.rep = e.rep GROUP BY 1, 2")
    return p.add("cbest", "SELECT m.cid, max(m.inter::DOUBLE / (s.w + w.v - m.inter)) AS jaccard FROM cmet m JOIN csize s ON m.cid = s.cid JOIN cwidth w ON m.column_id = w.column_id GROUP BY 1")


def with_sweep(p: Plan, levels: tuple[float, ...]) -> Plan:
    """``p`` with the stages of the sweep baseline and the scores ``csc`` of its candidates; needs ``gt`` and ``ng``."""
    have = dict(p.stages)
    for name, sql in sweep(levels).stages:
        if name not in have:
            p.add(name, sql)
    with_sizes(p).add("cterms", "SELECT c.cid, e.term FROM cand c JOIN eqt e ON c.rep = e.rep").add("cnd", "SELECT cid, count(*) AS n FROM cterms GROUP BY 1")
    return p.add("csc", "SELECT g.gtd, t.cid, round(2.0 * count(*) / (min(d.n) + min(n.n_gtd)), 9) AS f1 FROM gt g JOIN cterms t ON g.term = t.term JOIN cnd d ON t.cid = d.cid JOIN ng n ON g.gtd = n.gtd GROUP BY 1, 2")


RELEVANT = "SELECT gtd, term FROM ({truth}) WHERE gtd IN (SELECT t.gtd FROM ({truth}) t JOIN cells c ON t.term = c.term)"


def methods(label: str, plan: Plan, levels: tuple[float, ...], truth: str | None = None) -> str:
    """Best F and number of clusters of the engine, of all sweep candidates and of the tuned sweep, for the true domains that the corpus meets."""
    p = with_sweep(scores(strong("column_local", plan=plan), truth=RELEVANT.format(truth=truth or truth_sql())), levels)
    p.add("grid", "SELECT t / 10.0::DOUBLE AS m, h::INTEGER AS h FROM range(1, 10) a(t), (VALUES (1), (3), (5), (7)) b(h)")
    p.add("fit", "SELECT g.m, g.h, b.cid FROM grid g JOIN cbest b ON round(b.jaccard, 12) >= g.m JOIN (SELECT DISTINCT cid, height FROM cand) c ON c.cid = b.cid AND c.height <= g.h")
    p.add("won", "SELECT m, h, sum(f) AS s FROM (SELECT f.m, f.h, s.gtd, max(s.f1) AS f FROM fit f JOIN csc s ON f.cid = s.cid GROUP BY 1, 2, 3) GROUP BY 1, 2")
    p.add("pick", "SELECT g.m, g.h FROM grid g LEFT JOIN won w ON g.m = w.m AND g.h = w.h LEFT JOIN (SELECT m, h, count(*) AS n FROM fit GROUP BY 1, 2) z ON g.m = z.m AND g.h = z.h ORDER BY round(coalesce(w.s, 0) / (SELECT count(*) FROM ng), 9) DESC, coalesce(z.n, 0), g.m, g.h LIMIT 1")
    p.add("chosen", "SELECT f.cid FROM fit f JOIN pick p ON f.m = p.m AND f.h = p.h")
    some = "SELECT '{l}' AS corpus, '{m}' AS method, n.gtd, round(coalesce(max(s.f1), 0), 6) AS best_f, (SELECT count({d}) FROM {c}) AS n_clusters FROM ng n LEFT JOIN (SELECT * FROM csc {w}) s ON n.gtd = s.gtd GROUP BY n.gtd"
    ours = f"SELECT '{label}' AS corpus, 'engine' AS method, gtd, round(best_f, 6) AS best_f, (SELECT count(*) FROM strong) AS n_clusters FROM ({BEST})"
    return p.query(" UNION ALL ".join([ours, some.format(l=label, m="sweep", d="DISTINCT cid", c="cand", w=""), some.format(l=label, m="sweep_tuned", d="*", c="chosen", w="WHERE cid IN (SELECT cid FROM chosen)")]))


def digest(salt: str, column: str = "term") -> str:
    return f"('0x' || substr(md5({column} || ':{salt}'), 1, 6))::BIGINT"


def misspelled_sql() -> str:
    return f"SELECT * FROM ({cells_sql()}) UNION SELECT 'noise/misspelled', unnest([term, translate(term, 'AEIOU', 'EIOUA')]) FROM ({truth_sql()}) WHERE gtd = 'region'"


def bridged_sql() -> str:
    gt = f"(SELECT term, CASE WHEN {digest('side')} % 5 < 3 THEN 'a' ELSE 'b' END AS side FROM ({truth_sql()}) WHERE gtd = 'brand')"
    rest = f"SELECT column_id, term FROM ({cells_sql()}) WHERE term NOT IN (SELECT term FROM {gt})"
    spread = f"SELECT 'bridge.' || side || '/' || CAST(k AS VARCHAR), term FROM {gt} CROSS JOIN range(0, 10) r(k) WHERE ({digest('row')} + k) % 5 <> 0"
    return f"{rest} UNION {spread} UNION SELECT 'bridge.a/0', min(term) FROM {gt} WHERE side = 'b' HAVING min(term) IS NOT NULL"


def ambiguous_sql() -> str:
    def deal(source: str, label: str, n: int, every: int) -> str:
        return f"SELECT '{label}' || CAST(k AS VARCHAR), term FROM {source} CROSS JOIN range(0, {n}) r(k) WHERE ({digest('a')} + k * 7) % {every} = 0"

    def pick(prefix: str) -> str:
        return f"(SELECT DISTINCT term FROM base WHERE column_id LIKE '{prefix}%')"

    hubs = "(SELECT 'HUB' || CAST(i AS VARCHAR) AS term FROM range(0, 6) h(i))"
    spread = f"SELECT 'ambig.hub/' || CAST(k AS VARCHAR), term FROM {hubs} CROSS JOIN range(0, 20) r(k) WHERE k % 2 = 0"
    parts = [deal(pick("cust.name/"), "ambig.surname/", 40, 25), deal(pick("part.adj/"), "ambig.surname/", 40, 2), spread, deal(pick("nation.by_region/"), "ambig.place/", 10, 3), deal(hubs, "ambig.place/", 10, 2)]
    return f"WITH base AS MATERIALIZED ({cells_sql()}) SELECT * FROM base UNION " + " UNION ".join(parts)


def heterogeneous_sql(names: tuple[str, ...], columns: int = 120, tenths: int = 4) -> str:
    listed = ", ".join(f"('{n}', {i})" for i, n in enumerate(names))
    d = len(names)
    return f"SELECT DISTINCT 'het/' || CAST(k AS VARCHAR) AS column_id, term FROM ({truth_sql()}) JOIN (VALUES {listed}) v(name, i) ON gtd = name CROSS JOIN range(0, {columns}) r(k) WHERE (k % {d} = i OR (k % 2 = 1 AND (k // {d}) % {d} = i)) AND ({digest('het')} + k * 7919) % 10 < {tenths}"


def overlapping_sql(pairs: tuple[tuple[str, str], ...], columns: int = 40, tenths: int = 8) -> tuple[str, str]:
    """(cells, true domains)"""
    truth = " UNION ".join(f"SELECT '{a}+{b}' AS gtd, term FROM ({truth_sql()}) WHERE gtd IN ('{a}', '{b}')" for a, b in pairs)
    return f"SELECT 'over.' || gtd || '/' || CAST(k AS VARCHAR) AS column_id, term FROM ({truth}) CROSS JOIN range(0, {columns}) r(k) WHERE ({digest('over')} + k * 7919) % 10 < {tenths}", truth


def variants_sql(percents: tuple[int, ...], trials: int) -> str:
    """Cells of the star corpus once for each large domain, share and trial, thinned."""
    grid = f"(SELECT p.percent, t.trial FROM (VALUES {', '.join(f'({p})' for p in percents)}) p(percent) CROSS JOIN range(1, {trials + 1}) t(trial))"
    return f"""WITH base AS MATERIALIZED ({cells_sql()}), gt AS MATERIALIZED ({truth_sql()}), big AS MATERIALIZED ({LARGE}),
hit AS MATERIALIZED (SELECT b.gtd, c.column_id, count(*) AS hits FROM base c JOIN big b ON c.term = b.term GROUP BY 1, 2),
target AS MATERIALIZED (SELECT h.* FROM hit h JOIN (SELECT column_id, count(*) AS n_terms FROM base GROUP BY 1) s ON h.column_id = s.column_id JOIN (SELECT gtd, count(*) AS n_gtd FROM big GROUP BY 1) n ON h.gtd = n.gtd WHERE 2 * hits > n_gtd OR 2 * hits > n_terms),
ranked AS MATERIALIZED (SELECT t.gtd, c.column_id, c.term, g.percent, g.trial, t.hits, row_number() OVER (PARTITION BY t.gtd, c.column_id, g.percent, g.trial ORDER BY md5(c.column_id || ':' || c.term || ':' || CAST(g.trial AS VARCHAR)), c.term) AS r FROM base c JOIN big b ON c.term = b.term JOIN target t ON t.gtd = b.gtd AND t.column_id = c.column_id CROSS JOIN {grid} g),
gone AS MATERIALIZED (SELECT gtd, percent, trial, column_id, term FROM ranked WHERE r <= (hits * percent) // 100),
names AS (SELECT DISTINCT b.gtd, g.percent, g.trial FROM big b CROSS JOIN {grid} g)
SELECT n.gtd || '/' || n.percent || '/' || n.trial || '|' || c.column_id AS column_id, n.gtd || '/' || n.percent || '/' || n.trial || '|' || c.term AS term FROM base c CROSS JOIN names n WHERE NOT EXISTS (SELECT 1 FROM gone x WHERE x.gtd = n.gtd AND x.percent = n.percent AND x.trial = n.trial AND x.column_id = c.column_id AND x.term = c.term)"""


def sampled_words_sql(percent: int) -> str:
    """Cells of the word corpus whose class's representative lies in the sample."""
    return f"WITH base AS MATERIALIZED ({words_sql()}), reps AS (SELECT term, min(term) OVER (PARTITION BY cols) AS rep FROM (SELECT term, list_sort(list(column_id)) AS cols FROM base GROUP BY term)) SELECT column_id, term FROM base WHERE term IN (SELECT term FROM reps WHERE ('0x' || substr(md5(rep), 1, 6))::BIGINT * 100 < {percent} * 16777216)"
