"""The queries' results in DuckDB's SQL, written from the definitions and not from the engine's shortcuts.

Similarities come from joins of single tokens, waste bounds from the literal case distinction, pivots
from a recursion over the permutation, costs and F1 from all pairs.
"""

from __future__ import annotations

_U = "(('0x' || substr(md5({}), 1, 8))::UBIGINT / 4294967296.0)"

_DOC = r"doc_rec AS (SELECT doc_id AS rid, list_distinct(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS tokens FROM documents)"
_ALL_PARTS = "all_rec AS (SELECT p_partkey AS rid, p_name, p_brand, p_type, list_distinct(list_filter(list_concat(string_split(lower(p_name), ' '), [lower(p_brand), lower(p_type)]), lambda t: t <> '')) AS tokens FROM part)"
_PART = """entry AS (SELECT min(p_partkey) AS rid, p_name, p_brand, arg_min(p_type, p_partkey) AS p_type, lower(p_name || ' ' || substr(p_brand, 7)) AS low FROM part GROUP BY p_name, p_brand),
part_rec AS (SELECT rid, p_name, p_brand, p_type, list_distinct(list_concat(list_transform(range(1, length(low) - 1), lambda i: substr(low, i, 3)), [lower(p_brand), lower(p_type)])) AS tokens FROM entry)"""

#: Documents by classes of equal tokens: ``doc_rec`` holds the smallest of each class, and those without tokens.
_DOC_ALL = _DOC.removeprefix("doc_rec AS (").removesuffix(")")
_CLASSES = f"SELECT rid, tokens, CASE WHEN len(tokens) > 0 THEN min(rid) OVER (PARTITION BY list_sort(tokens)) ELSE rid END AS head FROM ({_DOC_ALL})"
_DOC_HEADS = f"doc_rec AS (SELECT rid, tokens FROM ({_CLASSES}) WHERE rid = head)"


def _by_class(sql: str) -> str:
    """Clusters of the classes, with every copy in the cluster of its class."""
    return f"SELECT m.rid, c.cid FROM ({sql.replace(_DOC, _DOC_HEADS)}) c JOIN ({_CLASSES}) m ON m.head = c.rid"


def _cand(rec: str, tau: float = 0.3) -> str:
    return f"""tok AS (SELECT rid, len(tokens) AS n, unnest(tokens) AS token FROM {rec}),
cand AS (SELECT x.rid AS a, y.rid AS b, count(*)::DOUBLE / (x.n + y.n - count(*)) AS f FROM tok x JOIN tok y USING (token)
         WHERE x.rid < y.rid GROUP BY x.rid, y.rid, x.n, y.n HAVING count(*)::DOUBLE / (x.n + y.n - count(*)) > {tau})"""


_PART_TRUTH = "truth AS (SELECT rid, min(rid) OVER (PARTITION BY p_name) AS entity_id FROM part_rec)"
_DOC_TRUTH = """links AS (SELECT a AS s, b AS d FROM cand WHERE f > 0.55 UNION ALL SELECT b, a FROM cand WHERE f > 0.55),
reach AS (SELECT rid, rid AS r FROM doc_rec UNION SELECT reach.rid, links.d FROM reach JOIN links ON links.s = reach.r),
truth AS (SELECT rid, min(r) AS entity_id FROM reach GROUP BY rid)"""

_VOTE = """same AS (SELECT a, b, f, x.entity_id = y.entity_id AS same FROM cand JOIN truth x ON x.rid = a JOIN truth y ON y.rid = b),
votes AS (SELECT a, b, f, same, w AS worker, same <> ({u_vote} < CASE WHEN {u_pair} < {hard} THEN {eh} ELSE {ee} END) AS vote FROM same, range({n}) t(w)),
answers AS (SELECT a, b, f, count(*) FILTER (vote) AS n_yes, count(*) AS n_votes, count(*) FILTER (vote) / count(*)::DOUBLE AS fc FROM votes GROUP BY a, b, f)"""


def _votes(n: int, hard: float, eh: float, ee: float) -> str:
    return _VOTE.format(u_vote=_U.format("concat_ws('|', '7', a, b, w)"), u_pair=_U.format("concat_ws('|', '7', a, b)"), n=n, hard=hard, eh=eh, ee=ee)


_DENSE3, _DENSE5 = _votes(3, 0.35, 0.5, 0.085), _votes(5, 0.31, 0.5, 0.08)
_SPARSE3, _MEDIUM3 = _votes(3, 0.01, 0.5, 0.003), _votes(3, 0.15, 0.5, 0.018)
_SPARSE5, _MEDIUM5 = _votes(5, 0.002, 0.5, 0.001), _votes(5, 0.08, 0.5, 0.011)

_PART_BASE = f"{_PART}, {_cand('part_rec')}, {_PART_TRUTH}, {_DENSE3}"
_DOC_BASE = f"{_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}, {_SPARSE3}"


def _edges(rec: str) -> str:
    return f"""ranks AS (SELECT rid, row_number() OVER (ORDER BY md5('0|' || rid), rid) AS rank FROM {rec}),
edges AS (SELECT least(x.rank, y.rank) AS lo, greatest(x.rank, y.rank) AS hi, a, b, f FROM cand JOIN ranks x ON x.rid = a JOIN ranks y ON y.rid = b),
sym AS (SELECT lo AS s, hi AS d FROM edges UNION ALL SELECT hi, lo FROM edges)"""


_WASTE = """wasted AS (SELECT j AS rank, CASE
    WHEN EXISTS (SELECT 1 FROM sym e WHERE e.s = j AND e.d < j) THEN (SELECT count(*) FROM sym e WHERE e.s = j AND e.d > j)
    ELSE (SELECT count(*) FROM sym e WHERE e.s = j AND EXISTS (SELECT 1 FROM sym g WHERE g.s = e.d AND g.d < j)) END AS w,
    (SELECT count(*) FROM sym e WHERE e.s = j AND e.d > j) AS new_edges FROM (SELECT DISTINCT s AS j FROM sym)),
prefix AS (SELECT rank, w, new_edges, count(*) OVER o AS k, sum(w) OVER o AS cum_w, sum(new_edges) OVER o AS cum_edges FROM wasted WINDOW o AS (ORDER BY rank))"""

#: The sequential pivots: a list of assignments by rank; the next pivot is the first place without one.
_PIVOTS = """near AS (SELECT r.rank, coalesce(list(p.d) FILTER (p.d IS NOT NULL), []) AS nb FROM ranks r LEFT JOIN (
    SELECT lo AS s, hi AS d FROM edges JOIN answers USING (a, b) WHERE 2 * n_yes > n_votes UNION ALL SELECT hi, lo FROM edges JOIN answers USING (a, b) WHERE 2 * n_yes > n_votes) p ON p.s = r.rank GROUP BY r.rank),
lists AS (SELECT list(nb ORDER BY rank) AS nbs, count(*) AS n FROM near),
walk AS (SELECT list_transform(range(n), lambda z: 0::BIGINT) AS got FROM lists UNION ALL
    SELECT list_transform(got, lambda z, i: CASE WHEN z = 0 AND (i = p OR list_contains(nbs[p], i)) THEN p ELSE z END) FROM (SELECT got, list_position(got, 0)::BIGINT AS p FROM walk), lists WHERE p > 0),
final AS (SELECT got FROM walk WHERE coalesce(list_position(got, 0), 0) = 0),
placed AS (SELECT unnest(got) AS c, generate_subscripts(got, 1) AS r FROM final),
clusters AS (SELECT x.rid, y.rid AS cid FROM placed JOIN ranks x ON x.rank = r JOIN ranks y ON y.rank = c)"""

_PART_SEQ = f"WITH RECURSIVE {_PART_BASE}, {_edges('part_rec')}, {_PIVOTS}"
_DOC_SEQ = f"WITH RECURSIVE {_DOC_BASE}, {_edges('doc_rec')}, {_PIVOTS}"
_THIRD = "third AS (SELECT *, a % 3 + 1 AS batch_no FROM answers)"

_HIST = """tiles AS (SELECT f, fc, ntile(20) OVER (ORDER BY f, a, b) AS tile FROM third WHERE batch_no = 1),
bounds AS (SELECT f_hi, lag(f_hi) OVER (ORDER BY f_hi) AS f_lo, lead(f_hi) OVER (ORDER BY f_hi) IS NULL AS last, row_number() OVER (ORDER BY f_hi) AS bucket
           FROM (SELECT DISTINCT max(f) AS f_hi FROM tiles GROUP BY tile)),
hist AS (SELECT bucket, f_hi, f_lo, last, count(*) AS n, avg(fc) AS mean_fc FROM bounds JOIN tiles ON f <= f_hi AND (f_lo IS NULL OR f > f_lo) GROUP BY ALL)"""
_GUESS = "guessed AS (SELECT c.a, c.b, c.f, mean_fc AS est FROM cand c JOIN hist ON (f_lo IS NULL OR c.f > f_lo) AND (last OR c.f <= f_hi))"
_NAMED = """named AS (SELECT rid, min(rid) OVER (PARTITION BY cid) AS cid FROM clusters),
known AS (SELECT g.a, g.b, coalesce(t.fc, g.est) AS est, t.fc FROM guessed g LEFT JOIN third t ON t.a = g.a AND t.b = g.b AND t.batch_no = 1),
both_ways AS (SELECT a AS x, b AS y, est, fc FROM known UNION ALL SELECT b, a, est, fc FROM known),
size AS (SELECT cid, count(*) AS n FROM named GROUP BY cid)"""
_SPLIT = """split AS (SELECT 's:' || v.rid AS op_id, v.rid, v.cid AS c1, sum(1 - 2 * coalesce(e.est, 0)) AS est_benefit, count(*) FILTER (e.x IS NOT NULL AND e.fc IS NULL) AS cost
    FROM named v JOIN named u ON u.cid = v.cid AND u.rid <> v.rid LEFT JOIN both_ways e ON e.x = v.rid AND e.y = u.rid GROUP BY v.rid, v.cid)"""
_MERGE = """merge_ AS (SELECT 'm:' || v.cid || ':' || u.cid AS op_id, v.cid AS c1, u.cid AS c2, sum(2 * coalesce(e.est, 0) - 1) AS est_benefit, count(*) FILTER (e.x IS NOT NULL AND e.fc IS NULL) AS cost
    FROM named v JOIN named u ON v.cid < u.cid LEFT JOIN both_ways e ON e.x = v.rid AND e.y = u.rid GROUP BY v.cid, u.cid HAVING count(e.x) > 0)"""
_OPS = f"{_PART_SEQ}, {_THIRD}, {_HIST}, {_GUESS}, {_NAMED}, {_SPLIT}, {_MERGE}"

_SUPPLIER = """line AS (SELECT s_suppkey, s_name, row_number() OVER (ORDER BY s_name, s_suppkey) AS r FROM supplier),
pairs AS (SELECT least(x.s_suppkey, y.s_suppkey) AS a, greatest(x.s_suppkey, y.s_suppkey) AS b FROM line x JOIN line y ON y.r BETWEEN x.r + 1 AND x.r + 3),
named AS (SELECT a, b, p.s_name AS na, q.s_name AS nb FROM pairs JOIN supplier p ON p.s_suppkey = a JOIN supplier q ON q.s_suppkey = b)"""


def _metric(value: str) -> str:
    return f"""WITH {_PART}, pairs AS (SELECT x.rid AS a, y.rid AS b, len(list_intersect(x.tokens, y.tokens))::DOUBLE AS c, len(x.tokens) AS na, len(y.tokens) AS nb FROM part_rec x JOIN part_rec y ON x.rid < y.rid)
SELECT a, b, round({value}, 6) AS f FROM pairs WHERE {value} > 0.5"""


def _closure(base: str, rec: str, where: str) -> str:
    return f"""WITH RECURSIVE {base}, l AS (SELECT a AS s, b AS d FROM answers WHERE {where} UNION ALL SELECT b, a FROM answers WHERE {where}),
go AS (SELECT rid, rid AS r FROM {rec} UNION SELECT go.rid, l.d FROM go JOIN l ON l.s = go.r) SELECT rid, min(r) AS cid FROM go GROUP BY rid"""


_VOTES_T = f"""{_DOC}, {_cand('doc_rec')}, pairs AS (SELECT greatest(1, count(*)) AS n FROM cand),
v AS (SELECT event_id, user_id AS worker, event_id % n AS pair, {_U.format("concat_ws('|', '7', event_id % n, user_id)")} >= 0.2 AS vote, ts::TIMESTAMP AS t FROM events, pairs)"""
_TS = "strftime({}, '%Y-%m-%d %H:%M:%S')"
_DOCS_DUP = f"WITH RECURSIVE {_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}, rows AS (SELECT d.doc_id AS rid, lang, source, entity_id AS cid FROM documents d JOIN truth t ON t.rid = d.doc_id)"
_DUP = "count(*) AS n, count(*) FILTER (rid <> cid) AS n_dup, round(count(*) FILTER (rid <> cid) / count(*)::DOUBLE, 6) AS dup_rate"
_PAIR_COST = """(SELECT sum(CASE WHEN x.cid = y.cid THEN 1 - coalesce(e.{s}, 0) ELSE coalesce(e.{s}, 0) END) FROM clusters x JOIN clusters y ON x.rid < y.rid LEFT JOIN answers e ON e.a = x.rid AND e.b = y.rid)"""



def _soundex(name: str) -> str:
    """First letter and three codes; what is no letter parts equal codes, H and W do not."""
    codes = f"translate(regexp_replace(upper({name}), '[^A-Z]', '0', 'g'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', '01230127022455012623017202')"
    line = f"string_split(substr({codes}, 1, 1) || replace(substr({codes}, 2), '7', ''), '')"
    return f"(substr(upper({name}), 1, 1) || rpad(substr(array_to_string(list_filter({line}, lambda x, i: i > 1 AND x <> '0' AND x <> {line}[i - 1]), ''), 1, 3), 3, '0'))"


def _profile(name: str, base: str, rec: str, votes3: str, votes5: str) -> str:
    def error(k: int, votes: str) -> str:
        return f"""(WITH RECURSIVE {base}, {votes}, m AS (SELECT a, b, same, count(*) FILTER (vote) * 2 > count(*) AS yes FROM votes GROUP BY a, b, same)
SELECT (SELECT round(avg((vote <> same)::INT), 6) FROM votes) AS vote_error_{k}, (SELECT round(avg((yes <> same)::INT), 6) FROM m) AS majority_error_{k})"""

    return f"""SELECT * FROM (WITH RECURSIVE {base}, size AS (SELECT count(*) AS n FROM {rec}), t AS (SELECT entity_id, count(*) AS n FROM truth GROUP BY entity_id)
SELECT '{name}' AS workload, (SELECT count(*) FROM t) AS entities, (SELECT n FROM size) AS records, (SELECT count(*) FROM cand) AS candidates,
       round(2.0::DOUBLE * (SELECT count(*) FROM cand) / (SELECT n * (n - 1) FROM size), 6) AS density,
       round((SELECT count(*) FROM cand JOIN truth x ON x.rid = a JOIN truth y ON y.rid = b AND y.entity_id = x.entity_id) / (SELECT sum(n * (n - 1) / 2) FROM t)::DOUBLE, 6) AS recall), {error(3, votes3)}, {error(5, votes5)}"""


#: Places in the order of the whole text and of the sorted tokens; neighbours are up to nine places apart.
_NEAR = """line AS (SELECT rid, row_number() OVER (ORDER BY lower(coalesce(text, '')), rid) AS r1, row_number() OVER (ORDER BY array_to_string(list_sort(tokens), ' '), rid) AS r2 FROM doc_rec JOIN documents ON doc_id = rid),
near AS (SELECT least(x.rid, y.rid) AS a, greatest(x.rid, y.rid) AS b FROM line x JOIN line y ON y.r1 BETWEEN x.r1 + 1 AND x.r1 + 9
  UNION SELECT least(x.rid, y.rid), greatest(x.rid, y.rid) FROM line x JOIN line y ON y.r2 BETWEEN x.r2 + 1 AND x.r2 + 9)"""
_SAMPLED = f"""drawn AS (SELECT k, rid, row_number() OVER (PARTITION BY k ORDER BY {_U.format("'0|sample|' || k || '|' || rid")}, rid) AS r FROM doc_rec, range(5) t(k)),
told AS (SELECT DISTINCT e.a, e.b, e.f, 2 * n_yes > n_votes AS yes FROM answers e JOIN drawn x ON x.rid = a AND x.r <= 200 JOIN drawn y ON y.rid = b AND y.k = x.k AND y.r <= 200),
cuts AS (SELECT c.f AS cut, count(*) FILTER ((t.f >= c.f) = t.yes) AS good FROM (SELECT DISTINCT f FROM told) c, told t GROUP BY c.f UNION ALL SELECT 1.1, count(*) FILTER (NOT yes) FROM told),
best AS (SELECT arg_max(cut, (good, cut)) AS cut FROM cuts)"""
#: One pair after the other by falling score, with a list of labels and a list of label pairs known to differ.
_DEDUCED = f"""WITH RECURSIVE {_DOC_BASE}, place AS (SELECT rid, row_number() OVER (ORDER BY rid) AS p FROM doc_rec),
line AS (SELECT list({{'x': x.p, 'y': y.p, 'yes': 2 * n_yes > n_votes}} ORDER BY f DESC, a, b) AS ps, count(*) AS n FROM answers JOIN place x ON x.rid = a JOIN place y ON y.rid = b),
walk AS (SELECT 0::BIGINT AS i, (SELECT list(p ORDER BY p) FROM place) AS lab, []::BIGINT[] AS no UNION ALL
  SELECT i + 1, CASE WHEN fresh AND yes THEN list_transform(lab, lambda z: CASE WHEN z = hi THEN lo ELSE z END) ELSE lab END,
    CASE WHEN fresh AND NOT yes THEN list_append(no, lo * 10000000 + hi)
         WHEN fresh THEN list_transform(no, lambda k: least(CASE WHEN k // 10000000 = hi THEN lo ELSE k // 10000000 END, CASE WHEN k % 10000000 = hi THEN lo ELSE k % 10000000 END) * 10000000
                                                    + greatest(CASE WHEN k // 10000000 = hi THEN lo ELSE k // 10000000 END, CASE WHEN k % 10000000 = hi THEN lo ELSE k % 10000000 END)) ELSE no END
  FROM (SELECT *, lo <> hi AND NOT list_contains(no, lo * 10000000 + hi) AS fresh
        FROM (SELECT i, lab, no, ps[i + 1].yes AS yes, least(lab[ps[i + 1].x], lab[ps[i + 1].y]) AS lo, greatest(lab[ps[i + 1].x], lab[ps[i + 1].y]) AS hi FROM walk, line WHERE i < n))),
last AS (SELECT lab FROM walk, line WHERE i = n),
named AS (SELECT unnest(lab) AS c, generate_subscripts(lab, 1) AS p FROM last)
SELECT x.rid, y.rid AS cid FROM named JOIN place x USING (p) JOIN place y ON y.p = c"""
#: The same by records of falling sum of scores: of a record's pairs with earlier ones, the first into each cluster that
#: stood when its turn came. ``snap`` holds the labels of that moment, ``met`` the clusters already tried.
_BY_RECORD = f"""WITH RECURSIVE {_DOC_BASE}, place AS (SELECT rid, row_number() OVER (ORDER BY rid) AS p FROM doc_rec),
weight AS (SELECT p.rid, p.p, row_number() OVER (ORDER BY round(coalesce(sum(f), 0), 9) DESC, p.rid) AS turn FROM place p LEFT JOIN (SELECT a AS r, f FROM cand UNION ALL SELECT b, f FROM cand) ON r = p.rid GROUP BY p.rid, p.p),
told AS (SELECT CASE WHEN x.turn > y.turn THEN x.p ELSE y.p END AS v, CASE WHEN x.turn > y.turn THEN y.p ELSE x.p END AS u, greatest(x.turn, y.turn) AS turn, f, a, b, 2 * n_yes > n_votes AS yes
  FROM answers JOIN weight x ON x.rid = a JOIN weight y ON y.rid = b),
line AS (SELECT list({{'v': v, 'u': u, 'yes': yes}} ORDER BY turn, f DESC, a, b) AS ps, count(*) AS n FROM told),
walk AS (SELECT 0::BIGINT AS i, (SELECT list(p ORDER BY p) FROM place) AS lab, []::BIGINT[] AS no, []::BIGINT[] AS snap, []::BIGINT[] AS met UNION ALL
  SELECT i + 1, CASE WHEN fresh AND yes THEN list_transform(lab, lambda z: CASE WHEN z = hi THEN lo ELSE z END) ELSE lab END,
    CASE WHEN fresh AND NOT yes THEN list_append(no, lo * 10000000 + hi)
         WHEN fresh THEN list_transform(no, lambda k: least(CASE WHEN k // 10000000 = hi THEN lo ELSE k // 10000000 END, CASE WHEN k % 10000000 = hi THEN lo ELSE k % 10000000 END) * 10000000
                                                    + greatest(CASE WHEN k // 10000000 = hi THEN lo ELSE k // 10000000 END, CASE WHEN k % 10000000 = hi THEN lo ELSE k % 10000000 END)) ELSE no END,
    now, list_append(tried, now[u])
  FROM (SELECT *, NOT list_contains(tried, now[u]) AND lo <> hi AND NOT list_contains(no, lo * 10000000 + hi) AS fresh
        FROM (SELECT i, lab, no, ps[i + 1].yes AS yes, ps[i + 1].u AS u, least(lab[ps[i + 1].v], lab[ps[i + 1].u]) AS lo, greatest(lab[ps[i + 1].v], lab[ps[i + 1].u]) AS hi,
                CASE WHEN i > 0 AND ps[i].v = ps[i + 1].v THEN snap ELSE lab END AS now, CASE WHEN i > 0 AND ps[i].v = ps[i + 1].v THEN met ELSE []::BIGINT[] END AS tried
              FROM walk, line WHERE i < n))),
last AS (SELECT lab FROM walk, line WHERE i = n),
named AS (SELECT unnest(lab) AS c, generate_subscripts(lab, 1) AS p FROM last)
SELECT x.rid, y.rid AS cid FROM named JOIN place x USING (p) JOIN place y ON y.p = c"""


def _machine_pivot(seed: int = 0) -> str:
    scores = "answers AS (SELECT a, b, f, (f > 0.5)::INT AS n_yes, 1 AS n_votes FROM cand)"
    ranked = _edges("doc_rec").replace("md5('0|'", f"md5('{seed}|'")
    return f"WITH RECURSIVE {_DOC_BASE.replace(_SPARSE3, scores)}, {ranked}, {_PIVOTS} SELECT rid, cid FROM clusters"


#: Three permutations; the one with the least cost, of equal ones the first. The sum of all scores is left out.
_BEST_OF = f"""WITH {_DOC}, {_cand('doc_rec')}, every AS ({' UNION ALL '.join(f'SELECT {s} AS seed, rid, cid FROM ({_machine_pivot(s)})' for s in range(3))}),
within AS (SELECT seed, sum(n * (n - 1) / 2) AS pairs FROM (SELECT seed, cid, count(*) AS n FROM every GROUP BY seed, cid) GROUP BY seed),
inside AS (SELECT x.seed, sum(f) AS s FROM cand JOIN every x ON x.rid = a JOIN every y ON y.rid = b AND y.seed = x.seed AND y.cid = x.cid GROUP BY x.seed),
best AS (SELECT arg_min(seed, (round(pairs - 2 * coalesce(s, 0), 9), seed)) AS seed FROM within LEFT JOIN inside USING (seed))
SELECT rid, cid FROM every JOIN best USING (seed)"""
#: Rounds of hash draws over a list of assignments; places without a neighbour are alone.
_PARALLEL = f"""WITH RECURSIVE {_PART}, {_cand('part_rec')}, place AS (SELECT rid, row_number() OVER (ORDER BY rid) AS p FROM part_rec),
link AS (SELECT x.p AS s, y.p AS d FROM cand JOIN place x ON x.rid = a JOIN place y ON y.rid = b WHERE f > 0.5),
near AS (SELECT p, rid, coalesce(list(d) FILTER (d IS NOT NULL), []) AS nb FROM place LEFT JOIN (SELECT s, d FROM link UNION ALL SELECT d, s FROM link) ON s = p GROUP BY p, rid),
lists AS (SELECT list(nb ORDER BY p) AS nbs, list(rid ORDER BY p) AS rids, count(*) AS n FROM near),
walk AS (SELECT 0::BIGINT AS k, list_transform(nbs, lambda x, i: CASE WHEN len(x) = 0 THEN i ELSE 0 END)::BIGINT[] AS got FROM lists UNION ALL
  SELECT k + 1, list_transform(got, lambda z, i: CASE WHEN z <> 0 THEN z WHEN list_contains(drawn, i) THEN i ELSE coalesce(list_min(list_filter(drawn, lambda d: list_contains(nbs[i], d))), 0) END)::BIGINT[]
  FROM (SELECT k, got, nbs, CASE WHEN len(picked) > 0 THEN picked ELSE [list_position(got, 0)::BIGINT] END AS drawn
        FROM (SELECT k, got, nbs, list_filter(range(1, n + 1), lambda i: got[i] = 0 AND {_U.format("'0|' || k || '|' || rids[i]")} < 0.3) AS picked FROM walk, lists WHERE list_contains(got, 0)))),
last AS (SELECT got FROM walk WHERE NOT list_contains(got, 0)),
named AS (SELECT unnest(got) AS c, generate_subscripts(got, 1) AS p FROM last)
SELECT x.rid, y.rid AS cid FROM named JOIN place x USING (p) JOIN place y ON y.p = c"""

#: All partitions of up to eight places as the blocks' numbers, where a new block has the next number.
_BEST_DAYS = """WITH RECURSIVE seen AS (SELECT DISTINCT strftime(ts, '%Y-%m-%d') AS day, event_type AS t, user_id FROM events WHERE ts IS NOT NULL AND event_type IS NOT NULL AND user_id IS NOT NULL),
types AS (SELECT day, t, count(*) AS n, row_number() OVER (PARTITION BY day ORDER BY t) AS p FROM seen GROUP BY day, t),
score AS (SELECT x.day, x.p AS px, y.p AS py, (SELECT count(*) FROM seen u JOIN seen v USING (day, user_id) WHERE u.day = x.day AND u.t = x.t AND v.t = y.t) AS met, x.n + y.n AS total
  FROM types x JOIN types y ON y.day = x.day AND y.p > x.p),
grown AS (SELECT [1] AS block UNION ALL SELECT list_append(block, k::INT) FROM grown, range(1, 9) r(k) WHERE k <= list_max(block) + 1 AND len(block) < 8),
line AS (SELECT day, list(t ORDER BY t) AS names, count(*) AS k FROM types GROUP BY day),
every AS (SELECT day, names, block FROM line JOIN grown ON len(block) = k),
priced AS (SELECT e.day, names, block, round(coalesce(sum(CASE WHEN block[px] = block[py] THEN 1 - met / (total - met)::DOUBLE ELSE met / (total - met)::DOUBLE END), 0), 9) AS cost
  FROM every e LEFT JOIN score USING (day) GROUP BY ALL)
SELECT day, round(cost, 6) AS cost, array_to_string(list_transform(range(1, list_max(block) + 1), lambda b: array_to_string(list_filter(names, lambda t, i: block[i] = b), ',')), '|') AS parts
FROM priced QUALIFY row_number() OVER (PARTITION BY day ORDER BY cost, list_transform(range(1, list_max(block) + 1), lambda b: list_filter(names, lambda t, i: block[i] = b))) = 1"""
#: The worked example's end, by hand: the fourth record is split off and joins the last two, for a question each.
_EXAMPLE_END = "SELECT * FROM (VALUES (1::BIGINT, 1::BIGINT, 8), (2, 1, 8), (3, 1, 8), (4, 4, 8), (5, 4, 8), (6, 4, 8)) t(rid, cid, asked)"

ORACLE_SQL: dict[str, str] = {
    "doc_tokens": f"WITH {_DOC} SELECT rid, len(tokens)::INT AS n_tok, array_to_string(list_sort(tokens), ' ') AS tokens FROM doc_rec",
    "part_tokens": f"WITH {_ALL_PARTS} SELECT rid, len(tokens)::INT AS n_tok, array_to_string(list_sort(tokens), ' ') AS tokens FROM all_rec",
    "catalogue_tokens": f"WITH {_PART} SELECT rid, len(tokens)::INT AS n_tok, array_to_string(list_sort(tokens), '|') AS tokens FROM part_rec",
    "candidates_part_dense_large": f"""WITH {_ALL_PARTS}, classes AS (SELECT rid, tokens, min(rid) OVER (PARTITION BY list_sort(tokens)) AS head FROM all_rec WHERE len(tokens) > 0),
heads AS (SELECT rid, tokens FROM classes WHERE rid = head), {_cand('heads')} SELECT a, b, round(f, 6) AS f FROM cand UNION ALL SELECT head, rid, 1.0 FROM classes WHERE rid > head""",
    "entities_part_dense_large": f"WITH {_ALL_PARTS}, t AS (SELECT count(*) AS n FROM all_rec GROUP BY p_name, p_brand, p_type) SELECT n AS size, count(*) AS n_clusters FROM t GROUP BY n",
    "token_document_frequency": f"WITH {_DOC} SELECT token, count(*) AS df FROM (SELECT unnest(tokens) AS token FROM doc_rec) GROUP BY token",
    "qgram_and_shingle_counts": r"""WITH t AS (SELECT item_id, lower(text) AS low, regexp_extract_all(lower(text), '[\p{L}\p{N}]+') AS w FROM benchmark)
SELECT item_id, len(list_distinct(list_transform(range(1, length(low) - 1), lambda i: substr(low, i, 3))))::INT AS n_qgrams,
       len(list_distinct(list_transform(range(1, len(w) - 1), lambda i: array_to_string(w[i:i + 2], ' '))))::INT AS n_shingles FROM t""",
    "candidates_documents": f"WITH {_DOC}, {_cand('doc_rec')} SELECT a, b, round(f, 6) AS f FROM cand",
    "candidates_part_dense": f"WITH {_PART}, {_cand('part_rec')} SELECT a, b, round(f, 6) AS f FROM cand",
    "candidates_token_join_part": f"WITH {_PART}, {_cand('part_rec')} SELECT a, b, round(f, 6) AS f FROM cand",
    "candidates_tau_sweep": f"WITH {_PART}, {_cand('part_rec', 0.0)} SELECT tau::DOUBLE AS tau, count(*) FILTER (f > tau) AS n FROM cand, (VALUES (0.0), (0.3), (0.5), (0.8)) t(tau) GROUP BY tau",
    "candidate_degree_distribution": f"WITH {_PART}, {_cand('part_rec')}, d AS (SELECT rid, count(*) AS degree FROM (SELECT a AS rid FROM cand UNION ALL SELECT b FROM cand) GROUP BY rid) SELECT degree, count(*) AS n FROM d GROUP BY degree",
    "candidates_pages": rf"""WITH page_rec AS (SELECT page_id AS rid, list_distinct(regexp_extract_all(lower(regexp_replace(regexp_replace(html, '(?is)<(?:script|style)\b.*?</(?:script|style)\s*>', ' ', 'g'), '<[^>]*>', ' ', 'g')), '[\p{{L}}\p{{N}}]+')) AS tokens FROM pages),
{_cand('page_rec', 0.5)} SELECT a, b, round(f, 6) AS f FROM cand""",
    "candidates_conversations": rf"""WITH turn_rec AS (SELECT conv_id * 1000 + turn AS rid, list_distinct(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS tokens FROM conversations),
classes AS (SELECT rid, tokens, min(rid) OVER (PARTITION BY list_sort(tokens)) AS head FROM turn_rec WHERE len(tokens) > 0),
heads AS (SELECT rid, tokens FROM classes WHERE rid = head), {_cand('heads', 0.25)} SELECT a, b, round(f, 6) AS f FROM cand UNION ALL SELECT head, rid, 1.0 FROM classes WHERE rid > head""",
    "candidates_from_scores": f"WITH {_PART}, {_cand('part_rec')} SELECT a, b, round(f, 6) AS f FROM cand WHERE f > 0.5",
    "ask_all_pairs_cost": f"""SELECT * FROM (WITH {_PART}, {_cand('part_rec')} SELECT 'dense' AS workload, (SELECT count(*) * (count(*) - 1) // 2 FROM part_rec) AS all_pairs, (SELECT count(*) FROM cand) AS candidates)
UNION ALL SELECT * FROM (WITH {_DOC}, {_cand('doc_rec')} SELECT 'sparse', (SELECT count(*) * (count(*) - 1) // 2 FROM doc_rec), (SELECT count(*) FROM cand))
UNION ALL SELECT * FROM (WITH {_ALL_PARTS}, {_cand('all_rec')} SELECT 'dense_large', (SELECT count(*) * (count(*) - 1) // 2 FROM all_rec), (SELECT count(*) FROM cand))""",
    "sim_dice": _metric("2 * c / (na + nb)"),
    "sim_overlap": _metric("c / least(na, nb)"),
    "sim_set_cosine": _metric("c / sqrt(na::DOUBLE * nb)"),
    "sim_tfidf_cosine": f"""WITH {_PART}, {_cand('part_rec')}, w AS (SELECT token, ln(1 + (SELECT count(*) FROM part_rec)::DOUBLE / count(*)) AS w FROM tok GROUP BY token),
norm AS (SELECT rid, sqrt(sum(w * w)) AS n FROM tok JOIN w USING (token) GROUP BY rid)
SELECT a, b, round(sum(w * w) / (any_value(p.n) * any_value(q.n)), 6) AS f FROM cand JOIN tok x ON x.rid = a JOIN tok y ON y.rid = b AND y.token = x.token JOIN w ON w.token = x.token
JOIN norm p ON p.rid = a JOIN norm q ON q.rid = b GROUP BY a, b""",
    "sim_edit": f"WITH {_SUPPLIER} SELECT a, b, round(1 - levenshtein(na, nb)::DOUBLE / greatest(length(na), length(nb)), 6) AS f FROM named",
    "sim_jaro_winkler": f"WITH {_SUPPLIER} SELECT a, b, round(jaro_winkler_similarity(na, nb), 6) AS f FROM named",
    "sim_soundex": f"WITH {_SUPPLIER} SELECT a, b, {_soundex('na')} = {_soundex('nb')} AS same FROM named",
    "sim_vector_topk": """WITH s AS (SELECT q.vec_id AS query_id, c.vec_id, round(list_dot_product(q.embedding::DOUBLE[], c.embedding::DOUBLE[]) / sqrt(list_dot_product(q.embedding::DOUBLE[], q.embedding::DOUBLE[]) * list_dot_product(c.embedding::DOUBLE[], c.embedding::DOUBLE[])), 6) AS f
FROM embeddings q JOIN embeddings c ON q.vec_id % 50 = 0 AND c.vec_id <> q.vec_id)
SELECT query_id, vec_id, f FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY f DESC, vec_id) AS r FROM s) WHERE r <= 5""",
    "sorted_neighbourhood_pairs": f"""WITH {_PART}, line AS (SELECT rid, row_number() OVER (ORDER BY concat_ws(' ', p_name, p_brand, p_type) COLLATE "C", rid) AS r FROM part_rec)
SELECT DISTINCT least(x.rid, y.rid) AS a, greatest(x.rid, y.rid) AS b FROM line x JOIN line y ON y.r BETWEEN x.r + 1 AND x.r + 4""",
    "topk_similar_documents": f"""WITH {_DOC}, {_cand('doc_rec')}, s AS (SELECT a AS rid, b AS other, f FROM cand UNION ALL SELECT b, a, f FROM cand),
r AS (SELECT *, row_number() OVER (PARTITION BY rid ORDER BY f DESC, other)::INT AS place FROM s) SELECT rid, place, other, round(f, 6) AS f FROM r WHERE place <= 3""",
    "crowd_votes": f"WITH {_PART_BASE} SELECT a, b, worker::INT AS worker, vote FROM votes",
    "crowd_confidence": f"WITH {_PART}, {_cand('part_rec')}, {_PART_TRUTH}, {_DENSE5} SELECT a, b, n_yes::INT AS n_yes, n_votes::INT AS n_votes, round(fc, 6) AS fc FROM answers",
    "crowd_error_rate": " UNION ALL ".join(
        f"""SELECT * FROM (WITH {_PART}, {_cand('part_rec')}, {_PART_TRUTH}, {v}, m AS (SELECT a, b, same, count(*) FILTER (vote) * 2 > count(*) AS yes FROM votes GROUP BY a, b, same)
SELECT {k}::INT AS workers, (SELECT round(avg((vote <> same)::INT), 6) FROM votes) AS vote_error, (SELECT round(avg((yes <> same)::INT), 6) FROM m) AS majority_error)"""
        for k, v in ((3, _DENSE3), (5, _DENSE5))
    ),
    "hit_packing": f"""WITH {_PART_BASE}, {_THIRD}, p AS (SELECT a, b, batch_no, (row_number() OVER (PARTITION BY batch_no ORDER BY a, b) - 1) // 20 AS hit_no FROM third)
SELECT batch_no::INT AS batch_no, hit_no, count(*)::INT AS n, arg_min(a, (a, b)) AS first_a, arg_min(b, (a, b)) AS first_b FROM p GROUP BY ALL""",
    "hit_cost": f"WITH {_PART_BASE}, {_THIRD}, p AS (SELECT batch_no, ceil(count(*) / 20.0)::BIGINT AS n FROM third GROUP BY batch_no) SELECT sum(n)::BIGINT AS hits, (sum(n) * 6 / 100.0)::DOUBLE AS dollars FROM p",
    "qualified_workers": "SELECT user_id AS worker FROM events GROUP BY user_id HAVING count(*) >= 5 AND count(*) FILTER (value >= 0) >= 0.5 * count(*)",
    "workload_profile": " UNION ALL ".join(
        _profile(n, b, r, v3, v5)
        for n, b, r, v3, v5 in (
            ("dense", f"{_PART}, {_cand('part_rec')}, {_PART_TRUTH}", "part_rec", _DENSE3, _DENSE5),
            ("sparse", f"{_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}", "doc_rec", _SPARSE3, _SPARSE5),
            ("medium", f"{_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}", "doc_rec", _MEDIUM3, _MEDIUM5),
            ("dense_large", f"{_ALL_PARTS}, {_cand('all_rec')}, truth AS (SELECT rid, min(rid) OVER (PARTITION BY p_name, p_brand, p_type) AS entity_id FROM all_rec)", "all_rec", _DENSE3, _DENSE5),
        )
    ),
    "unasked_candidates": f"WITH {_PART_BASE}, {_THIRD} SELECT a, b FROM third WHERE batch_no <> 1",
    "asked_records": f"WITH {_PART_BASE}, {_THIRD} SELECT a AS rid FROM third WHERE batch_no = 1 UNION SELECT b FROM third WHERE batch_no = 1",
    "permutation_rank": "SELECT doc_id AS rid, row_number() OVER (ORDER BY md5('0|' || doc_id), doc_id) AS rank FROM documents",
    "waste_profile": f"WITH {_PART}, {_cand('part_rec')}, {_edges('part_rec')}, {_WASTE} SELECT rank, w, new_edges FROM wasted",
    "prefix_edge_counts": f"WITH {_PART}, {_cand('part_rec')}, {_edges('part_rec')}, {_WASTE} SELECT rank, k, cum_w::BIGINT AS cum_w, cum_edges::BIGINT AS cum_edges FROM prefix",
    "batch_size_choice": f"""WITH {_PART}, {_cand('part_rec')}, {_edges('part_rec')}, {_WASTE}, e AS (SELECT unnest([0.0, 0.1, 0.2, 0.4, 0.8])::DOUBLE AS eps),
fits AS (SELECT eps, k, rank, cum_w <= eps * cum_edges + 1e-9 AS ok FROM prefix, e), stop AS (SELECT eps, coalesce(min(k) FILTER (NOT ok), 1000000000) AS k FROM fits GROUP BY eps)
SELECT eps, 'max' AS scan, max(k) AS k, max(rank) AS last_rank FROM fits WHERE ok GROUP BY eps
UNION ALL SELECT f.eps, 'first_break', max(f.k), max(f.rank) FROM fits f JOIN stop s ON s.eps = f.eps AND f.k < s.k GROUP BY f.eps""",
    "pivot_sequential_documents": _by_class(f"{_DOC_SEQ} SELECT rid, cid FROM clusters"),
    "pivot_sequential_part": f"{_PART_SEQ} SELECT rid, cid FROM clusters",
    "pivot_adaptive_documents": f"{_DOC_SEQ} SELECT rid, cid FROM clusters",
    "pivot_adaptive_part": f"{_PART_SEQ} SELECT rid, cid FROM clusters",
    "pivot_sequential_in_one_task": f"{_PART_SEQ} SELECT rid, min(rid) OVER (PARTITION BY cid) AS cid FROM clusters",
    "pivot_one_batch_documents": f"{_DOC_SEQ} SELECT rid, cid FROM clusters",
    "pivot_sequential_asked": f"{_PART_SEQ} SELECT e.a, e.b FROM edges e JOIN placed p ON p.r = e.lo JOIN placed q ON q.r = e.hi WHERE p.c = e.lo AND q.c >= e.lo",
    "machine_cost_lambda": f"{_PART_SEQ} SELECT round({_PAIR_COST.format(s='f')}, 6) AS cost",
    "crowd_cost_lambda": f"{_PART_SEQ} SELECT round({_PAIR_COST.format(s='fc')}, 6) AS cost",
    "pairwise_f1": f"""{_PART_SEQ}, p AS (SELECT x.cid = y.cid AS mine, t.entity_id = u.entity_id AS real FROM clusters x JOIN clusters y ON x.rid < y.rid JOIN truth t ON t.rid = x.rid JOIN truth u ON u.rid = y.rid),
c AS (SELECT count(*) FILTER (mine AND real) AS tp, count(*) FILTER (mine) AS predicted, count(*) FILTER (real) AS actual FROM p)
SELECT tp, predicted, actual, round(tp / predicted::DOUBLE, 6) AS prec, round(tp / actual::DOUBLE, 6) AS recall, round(2 * tp / (predicted + actual)::DOUBLE, 6) AS f1 FROM c""",
    "cluster_sizes": f"{_PART_SEQ}, s AS (SELECT count(*) AS size FROM clusters GROUP BY cid) SELECT size, count(*) AS n_clusters FROM s GROUP BY size",
    "candidate_recall": f"WITH {_PART}, {_cand('part_rec')}, {_PART_TRUTH} SELECT round(count(c.a) / count(*)::DOUBLE, 6) AS recall FROM truth x JOIN truth y ON x.entity_id = y.entity_id AND x.rid < y.rid LEFT JOIN cand c ON c.a = x.rid AND c.b = y.rid",
    "histogram_equidepth": f"WITH {_PART_BASE}, {_THIRD}, {_HIST} SELECT bucket::INT AS bucket, round(f_hi, 6) AS f_hi, n, round(mean_fc, 6) AS mean_fc FROM hist",
    "histogram_estimates": f"WITH {_PART_BASE}, {_THIRD}, {_HIST}, {_GUESS} SELECT a, b, round(f, 6) AS f, round(est, 6) AS est FROM guessed",
    "split_operations": f"{_OPS} SELECT op_id, rid, c1, round(est_benefit, 6) AS est_benefit, cost FROM split",
    "merge_operations": f"{_OPS} SELECT op_id, c1, c2, round(est_benefit, 6) AS est_benefit, cost FROM merge_",
    "operation_pack": f"""{_OPS}, ops AS (SELECT op_id, [c1] AS cs, est_benefit, cost FROM split UNION ALL SELECT op_id, [c1, c2], est_benefit, cost FROM merge_),
paid AS (SELECT *, round(est_benefit / cost, 9) AS ratio, row_number() OVER (ORDER BY round(est_benefit / cost, 9) DESC, op_id) AS i FROM ops WHERE cost > 0 AND est_benefit > 1e-9),
line AS (SELECT list({{'cs': cs, 'cost': cost}} ORDER BY i) AS os, count(*) AS n FROM paid),
scan AS (SELECT 0::BIGINT AS i, []::BIGINT[] AS used, 0::BIGINT AS spent, []::BIGINT[] AS taken UNION ALL
  SELECT i + 1, CASE WHEN ok THEN list_concat(used, os[i + 1].cs) ELSE used END, CASE WHEN ok THEN spent + os[i + 1].cost ELSE spent END, CASE WHEN ok THEN list_append(taken, i + 1) ELSE taken END
  FROM (SELECT scan.*, os, spent < 40 AND NOT list_has_any(used, os[i + 1].cs) AS ok FROM scan, line WHERE i < n))
SELECT op_id, round(est_benefit, 6) AS est_benefit, cost, round(ratio, 6) AS ratio FROM paid WHERE i IN (SELECT unnest(taken) FROM scan, line WHERE scan.i = n)""",
    "ask_all_closure_documents": _by_class(_closure(f"{_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}, {_MEDIUM3}", "doc_rec", "2 * n_yes > n_votes")),
    "ask_all_pivot_documents": _by_class(f"WITH RECURSIVE {_DOC}, {_cand('doc_rec')}, {_DOC_TRUTH}, {_MEDIUM3}, {_edges('doc_rec')}, {_PIVOTS} SELECT rid, cid FROM clusters"),
    "ask_all_sorted_neighbourhood_documents": _closure(f"{_DOC_BASE}, {_NEAR}", "doc_rec", "2 * n_yes > n_votes AND EXISTS (SELECT 1 FROM near WHERE near.a = answers.a AND near.b = answers.b)"),
    "sampled_generalisation_documents": _by_class(_closure(f"{_DOC_BASE}, {_SAMPLED}", "doc_rec", "f >= (SELECT cut FROM best)")),
    "transitive_by_score_serial_documents": _DEDUCED,
    "transitive_by_score_documents": _DEDUCED,
    "machine_parallel_pivot_part": _PARALLEL,
    "transitive_by_node_documents": _by_class(_BY_RECORD),
    "pivot_best_of_documents": _by_class(_BEST_OF),
    "machine_only_closure": _closure(_PART_BASE, "part_rec", "f > 0.5"),
    "machine_only_pivot": _machine_pivot(),
    "example_optimal_partition": _BEST_DAYS,
    "example_waste_cases": f"WITH {_DOC}, {_cand('doc_rec')}, {_edges('doc_rec')}, {_WASTE} SELECT rank, w, cum_w::BIGINT AS cum_w, cum_edges::BIGINT AS cum_edges FROM prefix",
    "example_full_run": "SELECT * FROM (VALUES (1::BIGINT, 1::BIGINT, 6), (2, 1, 6), (3, 1, 6), (4, 1, 6), (5, 5, 6), (6, 5, 6)) t(rid, cid, asked)",
    "example_refine_batched": _EXAMPLE_END,
    "example_refine_sequential": _EXAMPLE_END,
    "example_refine_batches": """SELECT * FROM (VALUES (1, 1::BIGINT, 1::BIGINT, 1::BIGINT, 0.94::DOUBLE, 1.0::DOUBLE, 1::BIGINT, 0.94::DOUBLE, 9.0::DOUBLE, 3::BIGINT, 0.375::DOUBLE),
  (2, 1, 1, 1, 1.0, 1.2, 1, 1.0, 6.0, 2, 0.25)) t(batch, ops, applied, asked, benefit, exact_benefit, cost, psi, most, unknown, budget)""",
    "golden_part": f"""WITH {_PART}, {_PART_TRUTH}, r AS (SELECT entity_id AS cid, p.*, concat_ws(' ', p_name, p_brand, p_type) AS text FROM part_rec p JOIN truth USING (rid)),
m AS (SELECT cid, p_brand, count(*) AS n FROM r GROUP BY ALL), t AS (SELECT cid, p_type, count(*) AS n FROM r GROUP BY ALL)
SELECT cid, count(*) AS n_records, min(p_name) AS p_name, (SELECT arg_min(p_brand, (-n, p_brand)) FROM m WHERE m.cid = r.cid) AS p_brand,
       (SELECT arg_min(p_type, (-n, p_type)) FROM t WHERE t.cid = r.cid) AS p_type, arg_max(text, (length(text), text)) AS text FROM r GROUP BY cid""",
    "revenue_by_entity": """WITH m AS (SELECT p_partkey, min(p_partkey) OVER (PARTITION BY p_name) AS cid FROM part)
SELECT coalesce(cid, l_partkey) AS l_partkey, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem LEFT JOIN m ON p_partkey = l_partkey GROUP BY 1""",
    "duplicate_rate_by_source": f"{_DOCS_DUP} SELECT source, {_DUP} FROM rows GROUP BY source",
    "duplicate_rate_rollup": f"{_DOCS_DUP} SELECT lang, source, {_DUP} FROM rows GROUP BY ROLLUP (lang, source)",
    "duplicate_rate_cube": f"{_DOCS_DUP} SELECT lang, source, {_DUP} FROM rows GROUP BY CUBE (lang, source)",
    "duplicate_rate_grouping_sets": f"{_DOCS_DUP} SELECT lang, source, count(*) AS n, count(*) FILTER (rid <> cid) AS n_dup FROM rows GROUP BY GROUPING SETS ((lang), (source))",
    "near_duplicate_label_conflicts": f"{_DOCS_DUP} SELECT cid, count(*) AS n, min(quality) <> max(quality) AS conflict FROM rows JOIN labels ON doc_id = rid GROUP BY cid HAVING count(*) > 1",
    "method_agreement": f"""{_DOC_SEQ}, named AS (SELECT rid, min(rid) OVER (PARTITION BY cid) AS cid FROM clusters)
SELECT count(*) FILTER (cid = entity_id) AS same, count(*) FILTER (cid <> entity_id) AS only_crowd FROM named JOIN truth USING (rid)""",
    "medoid_record": f"""WITH {_PART}, {_PART_TRUTH}, s AS (SELECT t.entity_id, x.rid, round(sum(len(list_intersect(x.tokens, y.tokens))::DOUBLE / len(list_distinct(list_concat(x.tokens, y.tokens)))), 9) AS s
FROM part_rec x JOIN truth t ON t.rid = x.rid JOIN truth u ON u.entity_id = t.entity_id JOIN part_rec y ON y.rid = u.rid GROUP BY t.entity_id, x.rid)
SELECT entity_id, arg_min(rid, (-s, rid)) AS medoid FROM s GROUP BY entity_id""",
    "prefix_tokens_udtf": f"""WITH {_PART}, t AS (SELECT rid, unnest(tokens) AS token FROM part_rec), d AS (SELECT token, count(*) AS df FROM t GROUP BY token),
r AS (SELECT rid, token, row_number() OVER (PARTITION BY rid ORDER BY df, token COLLATE "C") - 1 AS place, count(*) OVER (PARTITION BY rid) AS n FROM t JOIN d USING (token))
SELECT rid, place::INT AS place, token FROM r WHERE place < n - floor(0.3 * n + 1e-9)""",
    "sql_jaccard": r"""WITH t AS (SELECT item_id, list_distinct(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS w FROM benchmark)
SELECT x.item_id AS a, y.item_id AS b, round(len(list_intersect(x.w, y.w))::DOUBLE / len(list_distinct(list_concat(x.w, y.w))), 6) AS f FROM t x JOIN t y ON y.item_id = x.item_id + 1""",
    "linkage_benchmark_documents": rf"""WITH {_DOC}, i AS (SELECT item_id, list_distinct(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS w FROM benchmark)
SELECT rid, item_id, round(len(list_intersect(tokens, w))::DOUBLE / len(w), 6) AS f FROM doc_rec, i WHERE len(list_intersect(tokens, w)) >= 0.9 * len(w)""",
    "votes_tumbling": f"WITH {_VOTES_T} SELECT {_TS.format('date_trunc(\'day\', t)')} AS from_ts, {_TS.format('date_trunc(\'day\', t) + INTERVAL 1 DAY')} AS to_ts, count(*) AS n_votes, count(*) FILTER (vote) AS n_yes FROM v GROUP BY date_trunc('day', t)",
    "votes_sliding": f"""WITH {_VOTES_T}, w AS (SELECT date_trunc('day', t) - to_days(k::INT) AS s, vote FROM v, range(2) r(k))
SELECT {_TS.format('s')} AS from_ts, {_TS.format('s + INTERVAL 2 DAY')} AS to_ts, count(*) AS n_votes, count(*) FILTER (vote) AS n_yes FROM w GROUP BY s""",
    "worker_sessions": f"""WITH {_VOTES_T}, g AS (SELECT *, coalesce(t >= lag(t) OVER (PARTITION BY worker ORDER BY t) + INTERVAL 12 HOUR, true) AS fresh FROM v),
s AS (SELECT *, sum(fresh::INT) OVER (PARTITION BY worker ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM g)
SELECT {_TS.format('min(t)')} AS from_ts, {_TS.format('max(t) + INTERVAL 12 HOUR')} AS to_ts, worker, count(*) AS n_votes, count(*) FILTER (vote) AS n_yes FROM s GROUP BY worker, k""",
    "late_votes": f"""WITH {_VOTES_T}, arrived AS (SELECT * REPLACE (CASE WHEN event_id % 10 = 0 THEN 10 * (event_id + 40) + 1 ELSE 10 * event_id END AS event_id) FROM v),
m AS (SELECT *, max(t) OVER (ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS newest FROM arrived)
SELECT event_id, worker, pair, {_TS.format('t')} AS answered_at FROM m WHERE epoch(date_trunc('second', newest)) - epoch(date_trunc('second', t)) > 3600""",
    "votes_once_per_worker": f"""WITH {_VOTES_T} SELECT event_id, worker, pair, vote, {_TS.format('t')} AS answered_at
FROM (SELECT *, row_number() OVER (PARTITION BY worker, pair ORDER BY t, event_id) AS r FROM v) WHERE r = 1""",
    "worker_answers_json": "SELECT user_id AS worker, count(*) AS n, sum((props->>'$.k')::BIGINT)::BIGINT AS sum_k FROM events GROUP BY user_id",
}
