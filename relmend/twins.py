"""SQL twins of the queries: shared table expressions for the carriers, and one statement a query."""

from __future__ import annotations

import itertools

from relmend.functions.keys import PRIME, uhash_sql
from relmend.functions.pdf import Z99
from relmend.sources.carriers import SLOTS

THIRD = 1 / 3
DAY0 = "TIMESTAMP '2024-01-01'"

#: Activity lineage: entity, kin, and the learning range of the ancestor edge.
LINEAGE = f"""ev AS (SELECT event_id AS eid, user_id, CAST(floor((epoch(ts) - epoch({DAY0})) / 600) AS BIGINT) AS born FROM events),
clean AS (SELECT eid, born, lead(born) OVER (PARTITION BY user_id ORDER BY eid) AS died FROM ev),
par AS (SELECT greatest(1, count(*) // 154) AS s FROM events),
lim AS (SELECT CASE WHEN s < 20 THEN 4 ELSE 15 END AS glo, CASE WHEN s < 20 THEN 80 ELSE 45 END AS ghi FROM par),
kin AS (SELECT eid, eid - s AS kin_eid, 'P1' AS role FROM ev, par WHERE eid - s >= 0
   UNION ALL SELECT eid, eid - s - greatest(1, s // 10), 'P2' FROM ev, par WHERE eid - s - greatest(1, s // 10) >= 0)"""


def altered(cleared: float = THIRD, corrupt: float = 0.0) -> str:
    """Entity after clearing, and after corruption where asked for."""
    gone = f"{uhash_sql('eid', 11)} < {cleared * PRIME!r}"
    hit = f"NOT cleared AND {uhash_sql('eid', 23)} < {corrupt / (1 - cleared) * PRIME!r}"
    wrong = lambda a, salt: f"CASE WHEN cleared OR {a} IS NULL THEN NULL WHEN corrupt THEN {uhash_sql('eid', salt)} % {SLOTS} ELSE {a} END AS {a}"
    return f"""marked AS (SELECT *, {gone} AS cleared FROM clean),
hit AS (SELECT *, {hit} AS corrupt FROM marked),
ent AS (SELECT eid, cleared, corrupt, {wrong('born', 101)}, {wrong('died', 103)} FROM hit)"""


def hist(name: str, diff: str, source: str, bounds: tuple[str, str]) -> str:
    return f"{name} AS (SELECT d AS bin, count(*) AS n, count(*) / sum(count(*)) OVER () AS p FROM (SELECT {diff} AS d FROM {source}) WHERE d BETWEEN {bounds[0]} AND {bounds[1]} GROUP BY d)"


def models(entity: str = "ent") -> str:
    gap = f"(SELECT c.born - q.born AS d FROM kin JOIN {entity} c ON c.eid = kin.eid JOIN {entity} q ON q.eid = kin.kin_eid)"
    return hist("ha", "died - born", entity, ("0", "400")) + ",\n" + hist("hg", "d", gap, ("(SELECT glo FROM lim)", "(SELECT ghi FROM lim)"))


MESSAGES = """msg AS (SELECT eid AS nid, 'died' AS attr, born + bin AS bin, p AS mass, 'age' AS edge FROM ent, ha WHERE born IS NOT NULL
   UNION ALL SELECT eid, 'born', died - bin, p, 'age' FROM ent, ha WHERE died IS NOT NULL
   UNION ALL SELECT kin.eid, 'born', q.born + bin, p, 'gen' FROM kin JOIN ent q ON q.eid = kin.kin_eid, hg WHERE q.born IS NOT NULL
   UNION ALL SELECT kin.kin_eid, 'born', c.born - bin, p, 'gen' FROM kin JOIN ent c ON c.eid = kin.eid, hg WHERE c.born IS NOT NULL)"""
VOTES = """vt AS (SELECT nid, attr, bin, sum(mass) AS votes FROM msg GROUP BY ALL),
vote AS (SELECT nid, attr, bin, votes, votes / sum(votes) OVER (PARTITION BY nid, attr) AS mass FROM vt)"""
ELECTED = """isl AS (SELECT *, bin - row_number() OVER (PARTITION BY nid, attr ORDER BY bin) AS island FROM vote WHERE mass > 0),
reg AS (SELECT nid, attr, island, min(bin) AS lo, max(bin) AS hi, sum(mass) AS rm, sum(mass * bin) AS s1, sum(mass * bin * bin) AS s2 FROM isl GROUP BY ALL),
rk AS (SELECT *, row_number() OVER (PARTITION BY nid, attr ORDER BY round(rm, 9) DESC, round(s2 / rm - (s1 / rm) * (s1 / rm), 6), lo) AS r FROM reg),
el AS (SELECT nid, attr, lo, hi, rm FROM rk WHERE r = 1)"""
TRIMMED = """ins AS (SELECT v.nid, v.attr, v.bin, v.mass / el.rm AS mass FROM vote v JOIN el ON el.nid = v.nid AND el.attr = v.attr AND v.bin BETWEEN el.lo AND el.hi),
cdf AS (SELECT *, round(sum(mass) OVER (PARTITION BY nid, attr ORDER BY bin ROWS UNBOUNDED PRECEDING), 9) AS c FROM ins),
bef AS (SELECT *, coalesce(lag(c) OVER (PARTITION BY nid, attr ORDER BY bin), 0) AS b FROM cdf),
trm AS (SELECT nid, attr, bin, mass / sum(mass) OVER (PARTITION BY nid, attr) AS mass FROM bef WHERE c >= 0.005 AND b < 0.995),
sm AS (SELECT nid, attr, min(bin) AS lo, max(bin) AS hi, sum(mass * bin) AS mean, sqrt(greatest(0, sum(mass * bin * bin) - sum(mass * bin) * sum(mass * bin))) AS sd FROM trm GROUP BY ALL)"""
STATE = """va AS (SELECT eid AS nid, 'born' AS attr, born AS initial FROM ent UNION ALL SELECT eid, 'died', died FROM ent),
st AS (SELECT va.nid, va.attr, initial, coalesce(NOT (initial BETWEEN lo AND hi), false) AS suspect, lo, hi, mean, sd FROM va LEFT JOIN sm ON sm.nid = va.nid AND sm.attr = va.attr),
held AS (SELECT nid, attr, initial, suspect, CASE WHEN initial IS NOT NULL AND NOT suspect THEN initial ELSE mean END AS mean, CASE WHEN initial IS NOT NULL AND NOT suspect THEN 0 ELSE sd END AS sd,
   CASE WHEN initial IS NOT NULL AND NOT suspect THEN initial ELSE lo END AS low, CASE WHEN initial IS NOT NULL AND NOT suspect THEN initial ELSE hi END AS high FROM st),
tr AS (SELECT c.eid AS nid, 'born' AS attr, c.born AS actual, CASE WHEN e.cleared THEN 'cleared' WHEN e.corrupt THEN 'corrupt' ELSE 'kept' END AS action FROM clean c JOIN ent e USING (eid) WHERE c.born IS NOT NULL
   UNION ALL SELECT c.eid, 'died', c.died, CASE WHEN e.cleared THEN 'cleared' WHEN e.corrupt THEN 'corrupt' ELSE 'kept' END FROM clean c JOIN ent e USING (eid) WHERE c.died IS NOT NULL)"""

METERS = f"""dy AS (SELECT user_id AS sensor, datediff('day', {DAY0}, ts) + 1 AS epoch, count(*) AS n, sum(value) AS v, count(*) FILTER (event_type = 'purchase') AS p, count(*) FILTER (event_type = 'error') AS e FROM events GROUP BY ALL),
cell AS (SELECT sensor, epoch FROM (SELECT DISTINCT sensor FROM dy), range(1, 31) r(epoch)),
reading AS (SELECT (epoch << 40) | sensor AS nid, epoch, sensor, CAST(coalesce(sum(n) OVER w, 0) AS DOUBLE) AS a1, round(coalesce(sum(v) OVER w, 0), 6) AS a2, CAST(coalesce(sum(p) OVER w, 0) AS DOUBLE) AS a3, CAST(coalesce(sum(e) OVER w, 0) AS DOUBLE) AS a4
   FROM cell LEFT JOIN dy USING (sensor, epoch) WINDOW w AS (PARTITION BY sensor ORDER BY epoch ROWS UNBOUNDED PRECEDING)),
near AS (SELECT a.nid AS src_nid, b.nid AS dst_nid FROM reading a JOIN reading b ON abs(a.sensor - b.sensor) <= 1 AND abs(a.epoch - b.epoch) <= 1 AND a.nid <> b.nid),
nb AS (SELECT r.nid, avg(s.a1) AS nbr_a1, avg(s.a2) AS nbr_a2, count(s.nid) AS k FROM reading r LEFT JOIN near ON near.dst_nid = r.nid LEFT JOIN reading s ON s.nid = near.src_nid GROUP BY r.nid)"""


def sensor(cleared: float = 0.0) -> str:
    """Readings with a share cleared, their neighbours' averages, and the covariances of the rows where all four are known."""
    gone = f"{uhash_sql('nid', 11)} < {cleared * PRIME!r}"
    cov = ", ".join(f"covar_pop({a}, {b}) AS c_{a}_{b}" for a, b in itertools.combinations_with_replacement(SENSED, 2))
    return f"""part AS (SELECT nid, CASE WHEN {gone} THEN NULL ELSE a1 END AS a1, CASE WHEN {gone} THEN NULL ELSE a2 END AS a2 FROM reading),
about AS (SELECT r.nid, any_value(r.a1) AS a1, any_value(r.a2) AS a2, avg(s.a1) AS n1, avg(s.a2) AS n2 FROM part r LEFT JOIN near ON near.dst_nid = r.nid LEFT JOIN part s ON s.nid = near.src_nid GROUP BY r.nid),
cv AS (SELECT count(*) AS n, {", ".join(f"avg({a}) AS m_{a}" for a in SENSED)}, {cov} FROM about WHERE a1 IS NOT NULL AND a2 IS NOT NULL AND n1 IS NOT NULL AND n2 IS NOT NULL)"""


SENSED = ("a1", "a2", "n1", "n2")


def _cov(a: str, b: str) -> str:
    return "c_" + "_".join(sorted((a, b), key=SENSED.index))


def _det(rows: list[list[str]]) -> str:
    if len(rows) == 1:
        return rows[0][0]
    minors = ([r[:j] + r[j + 1 :] for r in rows[1:]] for j in range(len(rows)))
    return "(" + " ".join(f"{'-' if j % 2 else '+'} {rows[0][j]} * {_det(m)}" for j, m in enumerate(minors)) + ")"


def regression(name: str, y: str, terms: tuple[str, ...]) -> str:
    """One row: b_one, b_<term>.., sd and r2 of the regression of ``y``, by determinants of the covariances."""
    c = [[_cov(a, b) for b in terms] for a in terms]
    swapped = lambda k: [[_cov(a, y) if j == k else v for j, v in enumerate(r)] for a, r in zip(terms, c, strict=True)]
    slopes = ", ".join(f"{_det(swapped(k))} / {_det(c)} AS b_{t}" for k, t in enumerate(terms))
    left = f"greatest(0, {_cov(y, y)} - {' - '.join(f'b_{t} * {_cov(t, y)}' for t in terms)})"
    return f"""{name} AS (SELECT m_{y} - {" - ".join(f"b_{t} * m_{t}" for t in terms)} AS b_one, {", ".join(f"b_{t}" for t in terms)}, sqrt({left} * n / greatest(1, n - {len(terms) + 1})) AS sd, 1 - {left} / {_cov(y, y)} AS r2 FROM (SELECT *, {slopes} FROM cv))"""


def fitted(name: str, values: dict[str, str]) -> str:
    return f"({name}.b_one + " + " + ".join(f"{name}.b_{t} * {v}" for t, v in values.items()) + ")"


def predicted(y: str, other: str) -> str:
    """(nid, attr, known, pm, ps) of the first round: all regressors where neighbours are known, a cleared partner worked out from them; else the partner alone."""
    around = {"n1": "n1", "n2": "n2"}
    whole, alone = fitted(f"f_{y}", {other: f"coalesce({other}, {fitted(f'g_{other}', around)})", **around}), fitted(f"h_{y}", {other: other})
    return f"SELECT nid, '{y}' AS attr, {y} AS known, CASE WHEN n1 IS NOT NULL THEN {whole} ELSE {alone} END AS pm, CASE WHEN n1 IS NOT NULL THEN f_{y}.sd WHEN {other} IS NOT NULL THEN h_{y}.sd END AS ps FROM about, f_{y}, g_{other}, h_{y}"


def over(*parts: str, select: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' * recursive}" + ",\n".join(parts) + "\n" + select


CLEARED = (LINEAGE, altered(), models())
BROKEN = (LINEAGE, altered(corrupt=0.15), models())
ROUND = (MESSAGES, VOTES, ELECTED, TRIMMED, STATE)

SQL: dict[str, str] = {
    "missing_profile": over(LINEAGE, select="SELECT count(*) AS n, count(born) AS n_born, count(died) AS n_died, count(*) FILTER (born IS NOT NULL AND died IS NOT NULL) AS n_both FROM clean"),
    "end_age_hist": over(LINEAGE, models("clean"), select="SELECT bin, n, round(p, 6) AS p FROM ha"),
    "parent_age_hist": over(LINEAGE, models("clean"), select="SELECT bin, n, round(p, 6) AS p FROM hg"),
    "parent_age_by_role": over(LINEAGE, "d AS (SELECT role, c.born - q.born AS bin FROM kin JOIN clean c ON c.eid = kin.eid JOIN clean q ON q.eid = kin.kin_eid)", select="SELECT role, bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY role), 6) AS p FROM d, lim WHERE bin BETWEEN glo AND ghi GROUP BY role, bin"),
    "bounded_hist_lineitem": over("d AS (SELECT datediff('day', o_orderdate, l_shipdate) AS bin FROM lineitem JOIN orders ON l_orderkey = o_orderkey)", select="SELECT bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS p FROM d WHERE bin BETWEEN 0 AND 94 GROUP BY bin"),
    "hist_moments": over(LINEAGE, models("clean"), "h AS (SELECT 'age' AS edge_id, bin, n FROM ha UNION ALL SELECT 'gen', bin, n FROM hg)", "s AS (SELECT edge_id, sum(n) AS n, sum(n * bin) AS s1, sum(n * bin * bin) AS s2 FROM h GROUP BY edge_id)",
        select="SELECT edge_id, round(s1 / n, 6) AS mean, round(sqrt(greatest(0, s2 / n - (s1 / n) * (s1 / n))), 6) AS sd, CAST(n AS BIGINT) AS n FROM s"),
    "hist_vs_normal": over(LINEAGE, models("clean"), "m AS (SELECT sum(p * bin) AS mu, sqrt(sum(p * bin * bin) - sum(p * bin) * sum(p * bin)) AS sg, min(bin) AS lo, max(bin) AS hi FROM ha)",
        "g AS (SELECT bin, exp(-0.5 * ((bin - mu) / sg) * ((bin - mu) / sg)) AS e FROM m, range(lo, hi + 1) r(bin))", "q AS (SELECT bin, e / sum(e) OVER () AS q FROM g)",
        "b AS (SELECT coalesce(p, 0) AS p, coalesce(q, 0) AS q, (coalesce(p, 0) + coalesce(q, 0)) / 2 AS m FROM ha FULL JOIN q USING (bin))",
        select="SELECT round(sum(CASE WHEN p > 0 THEN p * log2(p / m) ELSE 0 END) / 2 + sum(CASE WHEN q > 0 THEN q * log2(q / m) ELSE 0 END) / 2, 6) AS js, round(sum(abs(p - q)) / 2, 6) AS tv FROM b"),
    "node_table": over(LINEAGE, select="SELECT eid AS nid, 'born' AS attr, CAST(born AS DOUBLE) AS initial, born IS NULL AS is_missing FROM clean UNION ALL SELECT eid, 'died', CAST(died AS DOUBLE), died IS NULL FROM clean"),
    "explicit_links": over(LINEAGE, select="SELECT kin_eid AS src_nid, eid AS dst_nid, role, 1 AS direction FROM kin UNION ALL SELECT eid, kin_eid, role, -1 FROM kin"),
    "locality_links": over(METERS, select="SELECT src_nid, dst_nid FROM near"),
    "packed_keys": over(METERS, select="SELECT nid, sensor, epoch FROM reading"),
    "link_check": over(LINEAGE, select="SELECT (SELECT count(*) FROM kin WHERE kin_eid NOT IN (SELECT eid FROM ev) OR eid NOT IN (SELECT eid FROM ev)) AS dangling, (SELECT count(*) FROM kin WHERE eid = kin_eid) AS self_links, (SELECT CAST(coalesce(sum(c - 1), 0) AS BIGINT) FROM (SELECT count(*) AS c FROM kin GROUP BY eid, kin_eid, role)) AS duplicates"),
    "raw_cpd": over(LINEAGE, select="SELECT born, died, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY born), 6) AS p FROM clean WHERE died IS NOT NULL AND born IS NOT NULL GROUP BY born, died"),
    "prior_cpd": over(LINEAGE, select="SELECT born, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS p FROM clean WHERE born IS NOT NULL GROUP BY born"),
    "shrunk_cpd": over(LINEAGE, "d AS (SELECT died - born AS d, count(*) / sum(count(*)) OVER () AS p FROM clean WHERE died IS NOT NULL GROUP BY 1)", select="SELECT born, died, round(p, 6) AS p FROM (SELECT DISTINCT born, died FROM clean WHERE died IS NOT NULL) JOIN d ON d = died - born"),
    "cpd_size": over(LINEAGE, models("clean"), select="SELECT 'table' AS model, (SELECT count(*) FROM (SELECT DISTINCT born, died FROM clean WHERE died IS NOT NULL)) AS n_params UNION ALL SELECT 'histogram', count(*) FROM ha"),
    "emit_shift_end": over(*CLEARED, MESSAGES, select="SELECT nid AS dst_nid, min(bin) AS lo, max(bin) AS hi, count(*) AS bins, round(sum(mass * bin), 6) AS mean FROM msg WHERE attr = 'died' GROUP BY nid"),
    "emit_mirror_start": over(*CLEARED, MESSAGES, select="SELECT nid AS dst_nid, min(bin) AS lo, max(bin) AS hi, count(*) AS bins, round(sum(mass * bin), 6) AS mean FROM msg WHERE attr = 'born' AND edge = 'age' GROUP BY nid"),
    "emit_convolve_child": over(*CLEARED, "m AS (SELECT a.bin + g.bin AS d, sum(a.p * g.p) AS p FROM (SELECT -bin AS bin, p FROM ha) a, hg g GROUP BY 1)",
        select="SELECT kin.eid AS dst_nid, count(*) AS bins, min(e.died + d) AS lo, max(e.died + d) AS hi, round(sum(p * (e.died + d)), 6) AS mean FROM kin JOIN ent e ON e.eid = kin.kin_eid, m WHERE kin.role = 'P1' AND e.died IS NOT NULL GROUP BY kin.eid"),
    "vote_start": over(*CLEARED, MESSAGES, VOTES, select="SELECT nid, count(*) AS bins, round(sum(votes), 6) AS votes, round(max(mass), 6) AS highest, round(sum(mass * bin), 6) AS mean FROM vote WHERE attr = 'born' GROUP BY nid"),
    "weighted_vote": over(*CLEARED, MESSAGES, "vt AS (SELECT nid, attr, bin, sum(CASE WHEN edge = 'gen' THEN 3.0 ELSE 1.0 END * mass) AS votes FROM msg GROUP BY ALL)", "vote AS (SELECT nid, attr, bin, votes / sum(votes) OVER (PARTITION BY nid, attr) AS mass FROM vt)",
        select="SELECT nid, count(*) AS bins, round(max(mass), 6) AS highest, round(sum(mass * bin), 6) AS mean FROM vote WHERE attr = 'born' GROUP BY nid"),
    "elected_region": over(*CLEARED, MESSAGES, VOTES, ELECTED, select="SELECT nid, attr, lo, hi, round(rm, 6) AS mass FROM el"),
    "interval_trim": over(*CLEARED, MESSAGES, VOTES, ELECTED, TRIMMED, select="SELECT nid, attr, lo, hi, round(mean, 6) AS mean, round(sd, 4) AS sd FROM sm"),
    "outlier_round1": over(*BROKEN, *ROUND, select="SELECT nid, attr, initial, lo, hi, suspect FROM st WHERE initial IS NOT NULL"),
    "js_between_models": over(*CLEARED, "b AS (SELECT coalesce(x.p, 0) AS p, coalesce(y.p, 0) AS q, (coalesce(x.p, 0) + coalesce(y.p, 0)) / 2 AS m FROM ha x FULL JOIN hg y ON x.bin = y.bin)",
        select="SELECT 'age-gen' AS pair, round(sum(CASE WHEN p > 0 THEN p * log2(p / m) ELSE 0 END) / 2 + sum(CASE WHEN q > 0 THEN q * log2(q / m) ELSE 0 END) / 2, 6) AS js FROM b"),
    "round1_state": over(*BROKEN, *ROUND, select="SELECT nid, attr, initial, suspect, lo, hi, round(mean, 6) AS mean FROM st"),
    "repaired_wide": over(*BROKEN, *ROUND, select="SELECT nid AS eid, max(CASE WHEN attr = 'born' THEN round(mean, 6) END) AS born, max(CASE WHEN attr = 'died' THEN round(mean, 6) END) AS died, bool_or(attr = 'born' AND suspect) AS born_suspect, bool_or(attr = 'died' AND suspect) AS died_suspect FROM held GROUP BY nid"),
    "neighbor_average": over(METERS, select="SELECT nid, round(nbr_a1, 6) AS nbr_a1, round(nbr_a2, 6) AS nbr_a2, k FROM nb"),
    "linear_moments": over(METERS, "t AS (SELECT r.a1 AS y, r.a2 AS own_a2, nbr_a1, nbr_a2 FROM reading r JOIN nb USING (nid) WHERE nbr_a1 IS NOT NULL)",
        select="SELECT CAST(count(*) AS DOUBLE) AS n, round(sum(y), 2) AS sum_y, round(sum(y * y), 2) AS sum_yy, round(sum(own_a2 * y), 2) AS sum_own_y, round(sum(nbr_a1 * y), 2) AS sum_nbr1_y, round(sum(nbr_a2 * y), 2) AS sum_nbr2_y FROM t"),
    "linear_coefficients": over(METERS, sensor(), regression("f_a1", "a1", ("a2", "n1", "n2")), regression("f_a2", "a2", ("a1", "n1", "n2")),
        select=" UNION ALL ".join(f"SELECT '{y}' AS target, '{label}' AS term, round(b_{t}, 4) AS coef, round(sd, 4) AS sd, round(r2, 6) AS r2 FROM f_{y}" for y, o in (("a1", "a2"), ("a2", "a1")) for label, t in (("one", "one"), (f"own_{o}", o), ("nbr_a1", "n1"), ("nbr_a2", "n2")))),
    "linear_predictions": over(METERS, sensor(THIRD), *(regression(f"{kind}_{y}", y, terms) for y, o in (("a1", "a2"), ("a2", "a1")) for kind, terms in (("f", (o, "n1", "n2")), ("g", ("n1", "n2")), ("h", (o,)))),
        "pr AS (" + " UNION ALL ".join((predicted("a1", "a2"), predicted("a2", "a1"))) + ")", f"fl AS (SELECT *, coalesce(abs(known - pm) > {Z99!r} * ps, false) AS suspect FROM pr)",
        select="SELECT nid, attr, round(CASE WHEN known IS NULL OR suspect THEN pm ELSE known END, 3) AS mean, round(CASE WHEN known IS NULL OR suspect THEN ps ELSE 0 END, 4) AS sd, suspect FROM fl"),
    "link_suggestions": over(LINEAGE, select=" UNION ALL ".join(f"SELECT '{a}' AS a, '{b}' AS b, (SELECT round(corr({a}, {b}), 6) FROM clean WHERE {a} IS NOT NULL AND {b} IS NOT NULL) AS corr, round(sum(-p * log2(p)), 6) AS entropy, count(*) AS bins FROM (SELECT count(*) / sum(count(*)) OVER () AS p FROM clean WHERE {a} IS NOT NULL AND {b} IS NOT NULL GROUP BY {b} - {a})" for a, b in (("eid", "born"), ("eid", "died"), ("born", "died")))),
    "sensor_preclean": over(METERS, f"u AS (SELECT *, {uhash_sql('nid', 31)} AS u FROM reading)", f"b AS (SELECT nid, u < {0.18 * PRIME!r} AS planted, CASE WHEN u < {0.18 * PRIME!r} AND u % 2 = 0 THEN 1e6 ELSE a1 END AS a1, CASE WHEN u < {0.18 * PRIME!r} AND u % 2 <> 0 THEN -4.0 ELSE a2 END AS a2 FROM u)",
        select="SELECT planted, count(*) AS n, count(*) FILTER (NOT (a1 BETWEEN 0 AND 1e5 AND a2 BETWEEN 0 AND 1e7)) AS nulled FROM b GROUP BY planted"),
    "mean_imputer": over(METERS, f"x AS (SELECT 'a1' AS attr, a1 AS v, {uhash_sql('nid', 11)} < {THIRD * PRIME!r} AS gone FROM reading UNION ALL SELECT 'a2', a2, {uhash_sql('nid', 11)} < {THIRD * PRIME!r} FROM reading)", "m AS (SELECT attr, avg(v) AS mean FROM x WHERE NOT gone GROUP BY attr)",
        select="SELECT attr, round(any_value(mean), 4) AS mean, round(avg(abs(v - mean)), 4) AS mae FROM x JOIN m USING (attr) WHERE gone GROUP BY attr"),
    "mae_report": over(*BROKEN, *ROUND, select="SELECT attr, round(avg(abs(mean - actual)), 4) AS mae, round(avg(sd), 4) AS sd, count(*) AS n FROM tr JOIN held USING (nid, attr) WHERE action = 'cleared' AND mean IS NOT NULL GROUP BY ROLLUP (attr)"),
    "detection_confusion": over(*BROKEN, *ROUND, "c AS (SELECT count(*) FILTER (action = 'corrupt' AND suspect) AS tp, count(*) FILTER (action <> 'corrupt' AND suspect) AS fp, count(*) FILTER (action = 'corrupt' AND NOT suspect) AS fn, count(*) FILTER (action <> 'corrupt' AND NOT suspect) AS tn FROM tr JOIN held USING (nid, attr) WHERE initial IS NOT NULL)",
        select="SELECT tp, fp, fn, tn, round((tp + tn) / (tp + fp + fn + tn), 6) AS accuracy, round((fp + tn) / (tp + fp + fn + tn), 6) AS flag_none FROM c"),
    "coverage": over(*BROKEN, *ROUND, select="SELECT attr, count(*) AS missing, count(mean) AS inferred, count(*) FILTER (actual BETWEEN low AND high) AS covered FROM tr JOIN held USING (nid, attr) WHERE action = 'cleared' GROUP BY attr"),
    "flagged_share": over(*BROKEN, *ROUND, select="SELECT attr, round(avg(CAST(suspect AS INT)), 6) AS share, count(*) AS n FROM held WHERE initial IS NOT NULL GROUP BY attr"),
    "preclean_dedup": over("d AS (SELECT l_orderkey, l_linenumber, CASE WHEN l_quantity BETWEEN 1 AND 40 THEN l_quantity END AS l_quantity, l_shipdate, row_number() OVER (PARTITION BY l_orderkey, l_linenumber ORDER BY l_shipdate, l_partkey, l_suppkey, l_extendedprice, l_quantity, l_discount, l_tax) AS r FROM lineitem)", select="SELECT l_orderkey, l_linenumber, l_quantity, l_shipdate FROM d WHERE r = 1"),
    "rule_violations": over(*BROKEN, select="SELECT 'begin_before_end' AS rule, count(*) FILTER (NOT born <= died) AS n FROM ent UNION ALL SELECT 'begin_in_range', count(*) FILTER (NOT born BETWEEN 0 AND 4319) FROM ent"),
    "clear_levels": " UNION ALL ".join(f"SELECT CAST({level!r} AS DOUBLE) AS level, count(*) AS n_cleared FROM events WHERE {uhash_sql('event_id', 11)} < {level * PRIME!r}" for level in (0.1, 0.2, THIRD, 0.5)),
    "corrupt_levels": over(LINEAGE, altered(corrupt=0.15), f"h AS (SELECT eid, c.born AS before, CAST(abs(c.born) AS VARCHAR) AS s FROM clean c JOIN ent USING (eid) WHERE corrupt)",
        select=f"SELECT 'uniform' AS kind, eid, before, {uhash_sql('eid', 101)} % {SLOTS} AS after FROM h UNION ALL SELECT 'drop_digit', eid, before, CASE WHEN length(s) > 1 THEN CAST(substr(s, 2) AS BIGINT) ELSE 0 END FROM h UNION ALL SELECT 'swap_digits', eid, before, CAST(substr(s, 2, 1) || substr(s, 1, 1) || substr(s, 3) AS BIGINT) FROM h UNION ALL SELECT 'arbitrary', eid, before, {uhash_sql('eid', 101)} % {3 * SLOTS} - {SLOTS} FROM h"),
    "trusted_subset": over(*BROKEN, *ROUND, select="SELECT nid AS eid FROM held GROUP BY nid HAVING count(*) FILTER (initial IS NOT NULL AND NOT suspect) = 2"),
    "pseudo_loglik": over(LINEAGE, models("clean"), select="SELECT 'age' AS edge_id, round(sum(n * ln(p)), 4) AS loglik, CAST(sum(n) AS BIGINT) AS n FROM ha UNION ALL SELECT 'gen', round(sum(n * ln(p)), 4), CAST(sum(n) AS BIGINT) FROM hg"),
    "order_cadence_hist": over("o AS (SELECT o_orderkey AS eid, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS born, lag((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1, 1) OVER w AS p1, lag((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1, 2) OVER w AS p2 FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey))",
        "d AS (SELECT born - p1 AS bin FROM o UNION ALL SELECT born - p2 FROM o)", select="SELECT bin, count(*) AS n, round(count(*) / sum(count(*)) OVER (), 6) AS p FROM d WHERE bin BETWEEN 0 AND 80 GROUP BY bin"),
    "price_strip_error": over("p AS (SELECT p_partkey AS k, CAST(round(p_retailprice * 100) AS BIGINT) AS a1, CAST(round(p_size * 100) AS BIGINT) AS a2 FROM part)",
        "q AS (SELECT a.k, any_value(a.a1) AS a1, any_value(a.a2) AS a2, sum(b.a1) AS s1, sum(b.a2) AS s2, count(*) AS c FROM p a JOIN p b ON b.k BETWEEN a.k - 3 AND a.k + 3 AND a.k <> b.k GROUP BY a.k)",
        "t AS (SELECT sum(a1) AS t1, sum(a2) AS t2, count(*) AS n FROM p)",
        "x AS (SELECT 'a1' AS attr, sum(abs(a1 * c - s1) * (60 // c)) AS e, sum(abs(a1 * n - t1)) AS b, count(*) AS m, any_value(n) AS n FROM q, t UNION ALL SELECT 'a2', sum(abs(a2 * c - s2) * (60 // c)), sum(abs(a2 * n - t2)), count(*), any_value(n) FROM q, t)",
        select="SELECT attr, CAST((2 * e + m * 60) // (2 * m * 60) AS BIGINT) / 100.0::DOUBLE AS mae, CAST((2 * b + m * n) // (2 * m * n) AS BIGINT) / 100.0::DOUBLE AS baseline_mae FROM x"),
    "doc_linear": over("d AS (SELECT CAST(n_chars AS DOUBLE) AS a1, CAST(len(string_split(text, ' ')) AS DOUBLE) AS a2 FROM documents)", select="SELECT 'a1' AS attr, round(regr_slope(a1, a2), 5) AS slope, round(regr_r2(a1, a2), 5) AS r2 FROM d UNION ALL SELECT 'a2', round(regr_slope(a2, a1), 5), round(regr_r2(a2, a1), 5) FROM d"),
    "negative_control": over("e AS (SELECT value AS v, CAST(json_extract(props, '$.k') AS DOUBLE) AS k, CAST(hour(ts) AS DOUBLE) AS h, CAST(user_id AS DOUBLE) AS u FROM events)", select="SELECT 'props_k' AS attr, round(regr_r2(v, k), 5) AS r2 FROM e UNION ALL SELECT 'hour', round(regr_r2(v, h), 5) FROM e UNION ALL SELECT 'user', round(regr_r2(v, u), 5) FROM e"),
    "label_cpd": "SELECT quality, toxic, count(*) AS n, round(count(*) / sum(count(*)) OVER (PARTITION BY quality), 6) AS p FROM labels WHERE quality IS NOT NULL AND toxic IS NOT NULL GROUP BY quality, toxic",
    "reply_length": over("c AS (SELECT CAST(length(text) AS DOUBLE) AS y, CAST(length(lag(text) OVER (PARTITION BY conv_id ORDER BY turn, role, text)) AS DOUBLE) AS x FROM conversations)", select="SELECT count(*) AS n, round(regr_slope(y, x), 5) AS slope, round(regr_intercept(y, x), 3) AS intercept, round(regr_r2(y, x), 5) AS r2 FROM c WHERE x IS NOT NULL AND y IS NOT NULL"),
    "session_gaps": over("g AS (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS b FROM events)", select="SELECT user_id, count(*) FILTER (b IS NULL OR epoch(ts) - epoch(b) >= 43200) AS n_sessions FROM g GROUP BY user_id"),
    "meter_windows": f"SELECT date_trunc('day', ts) AS start, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1",
    "top_suspects": over(*BROKEN, *ROUND, select="SELECT nid, attr, round(abs(initial - mean) / greatest(sd, 1e-9), 4) AS distance FROM st WHERE suspect ORDER BY round(abs(initial - mean) / greatest(sd, 1e-9), 4) DESC, nid, attr LIMIT 50"),
    "suspect_diff": over(*BROKEN, *ROUND, select="SELECT nid, attr FROM st WHERE suspect EXCEPT SELECT nid, attr FROM tr WHERE action = 'corrupt'"),
    "value_pivot": over(LINEAGE, select="SELECT role, count(*) AS links, count(DISTINCT kin_eid) AS ancestors FROM kin GROUP BY GROUPING SETS ((role), ())"),
    "blanket_components": over(LINEAGE, altered(), "u AS (SELECT eid * 2 AS vid FROM ent WHERE born IS NULL UNION ALL SELECT eid * 2 + 1 FROM ent WHERE died IS NULL)",
        "l AS (SELECT kin_eid * 2 AS a, eid * 2 AS b FROM kin UNION ALL SELECT eid * 2, eid * 2 + 1 FROM ent UNION ALL SELECT x.kin_eid * 2, y.kin_eid * 2 FROM kin x JOIN kin y ON x.eid = y.eid AND x.role < y.role)",
        "e AS (SELECT DISTINCT a, b FROM (SELECT a, b FROM l UNION ALL SELECT b, a FROM l) WHERE a IN (FROM u) AND b IN (FROM u))",
        "reach(vid, low) AS (SELECT vid, vid FROM u UNION SELECT e.b, reach.low FROM reach JOIN e ON e.a = reach.vid WHERE reach.low < e.b)", select="SELECT vid, min(low) AS blanket_id FROM reach GROUP BY vid", recursive=True),
}
SQL["blanket_sizes"] = SQL["blanket_components"].replace("SELECT vid, min(low) AS blanket_id FROM reach GROUP BY vid", "SELECT size, count(*) AS n_blankets FROM (SELECT blanket_id, count(*) AS size FROM (SELECT vid, min(low) AS blanket_id FROM reach GROUP BY vid) GROUP BY blanket_id) GROUP BY size")
