"""The same methods as DuckDB SQL, step by step as common table expressions.

Written from the definitions, not from the Spark plans: where the engine uses packed words, thresholds as
running sums or halving, the SQL uses sets of bit positions, plain correlated sums or every depth.
"""

from __future__ import annotations

import math
import re

from . import workloads as w
from .functions.bloom import WORD
from .functions.hashing import family_hash_sql
from .operators.reduce import PLACE
from .plans.config import UNITS, Clock, Config, Sizes
from .plans.optimizer import cell_bits
from .sources.generators import DRAW, ORDER




def _words(table: str, ident: str, text: str) -> str:
    return f"""tok AS (SELECT {ident} AS item_id, unnest(string_split(regexp_replace(lower({text}), '[^\\p{{L}}]+', ' ', 'g'), ' ')) AS term FROM {table}),
tf AS (SELECT item_id, term, count(*) AS n FROM tok WHERE length(term) >= 1 GROUP BY 1, 2),
df AS (SELECT term, count(*) AS df, sum(n) AS cf FROM tf GROUP BY 1),
top AS (SELECT item_id, max(n) AS top, sum(n) AS size FROM tf GROUP BY 1)"""


def _text(table: str, ident: str, text: str, kind: str = "tfidf") -> str:
    head = _words(table, ident, text)
    if kind == "tfidf":
        s = f"n / top * (ln((SELECT count(*) FROM {table})::DOUBLE / df) / ln((SELECT count(*) FROM {table})::DOUBLE / (SELECT min(df) FROM df)))"
        scored = f"SELECT term, item_id, {s} AS s FROM tf JOIN df USING (term) JOIN top USING (item_id)"
    else:
        r = "ln(1 + n * (SELECT sum(cf) FROM df)::DOUBLE / (size * cf))"
        scored = f"SELECT term, item_id, r / max(r) OVER () AS s FROM (SELECT term, item_id, {r} AS r FROM tf JOIN df USING (term) JOIN top USING (item_id))"
    return f"{head},\nentries AS (SELECT term AS list_id, item_id, greatest(1, floor(s * {UNITS} + 0.5))::BIGINT AS score_u FROM ({scored}) WHERE s > 0)"


def _measure(source: str) -> str:
    """From (list_id, item_id, a)."""
    return f"""sums AS (SELECT list_id, item_id, sum(a)::BIGINT AS a FROM ({source}) WHERE a > 0 GROUP BY 1, 2),
entries AS (SELECT list_id, item_id, greatest(1, (a::HUGEINT * {UNITS}) // max(a) OVER (PARTITION BY list_id))::BIGINT AS score_u FROM sums)"""


def _parts() -> str:
    return f"""sold AS (SELECT l_partkey, sum(round(l_quantity)::BIGINT)::BIGINT AS sold FROM lineitem GROUP BY 1),
items AS (SELECT p.*, sold, sold::DOUBLE / max(sold) OVER () AS wt FROM part p JOIN sold ON p_partkey = l_partkey),
vals AS (SELECT p_partkey AS item_id, wt, 'name:' || unnest(string_split(lower(p_name), ' ')) AS list_id FROM items
  UNION SELECT p_partkey, wt, 'type:' || string_split(p_type, ' ')[1] FROM items UNION SELECT p_partkey, wt, 'brand:' || p_brand FROM items
  UNION SELECT p_partkey, wt, 'supp:' || l_suppkey FROM items JOIN lineitem ON p_partkey = l_partkey),
entries AS (SELECT list_id, item_id, greatest(1, floor(wt * {UNITS} + 0.5))::BIGINT AS score_u FROM vals
  WHERE list_id IN (SELECT list_id FROM vals GROUP BY 1 HAVING count(*) >= 5))"""


def _vectors() -> str:
    return f"""anchor AS (SELECT embedding AS a FROM embeddings ORDER BY vec_id LIMIT 1),
dims AS (SELECT vec_id AS item_id, unnest(range(1, {w.DIMS + 1})) AS d, embedding FROM embeddings),
flat AS (SELECT item_id, d, embedding[d]::DOUBLE AS x, (SELECT a FROM anchor)[d]::DOUBLE AS a FROM dims),
close AS (SELECT item_id, d, 1 - abs(x - a) / (max(x) OVER (PARTITION BY d) - min(x) OVER (PARTITION BY d)) AS s FROM flat),
entries AS (SELECT 'dim:' || (d - 1) AS list_id, item_id, greatest(1, floor(least(1.0, s) * {UNITS} + 0.5))::BIGINT AS score_u FROM close WHERE s > 0)"""


def _overlap(k: int = 20, omega: int | str = 600, theta: float = 0.7, ids: str = "SELECT DISTINCT p_partkey AS item_id FROM part") -> str:
    h = lambda i, size: family_hash_sql("item_id * 31 + l", i, str(size))
    size = omega - k if isinstance(omega, int) else f"({omega} - {k})"
    return f"""ids AS ({ids}),
first AS (SELECT item_id, row_number() OVER (ORDER BY h, item_id) AS base FROM (SELECT item_id, {h(ORDER, 1 << 30)} AS h FROM (SELECT item_id, 1 AS l FROM ids))),
many AS (SELECT item_id, base, l FROM first, (SELECT unnest(range(2, 11)) AS l)),
drawn AS (SELECT item_id, l, base, {k + 1} + {h(DRAW, size)} AS v FROM many WHERE base <= {k}),
nth AS (SELECT *, row_number() OVER (PARTITION BY l ORDER BY v, base) AS i FROM drawn),
placed AS (SELECT item_id, l, i, i + max(v - i) OVER (PARTITION BY l ORDER BY i) AS rnk FROM nth),
fill AS (SELECT item_id, l, row_number() OVER (PARTITION BY l ORDER BY h, item_id) AS f FROM (SELECT item_id, l, {h(ORDER, 1 << 30)} AS h FROM many WHERE base > {k})),
filled AS (SELECT item_id, l, f + (SELECT count(*) FROM placed p WHERE p.l = fill.l AND p.rnk - p.i < fill.f) AS rnk FROM fill),
every AS (SELECT 1 AS l, item_id, base AS rnk FROM first UNION ALL SELECT l, item_id, rnk FROM placed UNION ALL SELECT l, item_id, rnk FROM filled),
entries AS (SELECT 'overlap:' || l AS list_id, item_id, greatest(1, floor(pow(rnk, -{theta}::DOUBLE) * {UNITS} + 0.5))::BIGINT AS score_u, rnk FROM every)"""


ENTRIES = {
    "text": lambda: _text("documents", "doc_id", "text"),
    "text_lm": lambda: _text("documents", "doc_id", "text", "lm"),
    "pages": lambda: _text(f"(SELECT page_id, regexp_replace(html, '{w.PAGE_MARKUP}', ' ', 'g') AS body FROM pages)", "page_id", "body"),
    "turns": lambda: _text("(SELECT conv_id * 1000 + turn AS turn_id, text FROM conversations)", "turn_id", "text"),
    "parts": _parts,
    "years": lambda: _measure("SELECT year(l_shipdate)::VARCHAR AS list_id, l_partkey AS item_id, round(l_extendedprice * 100)::BIGINT AS a FROM lineitem"),
    "events": lambda: _measure("SELECT event_type AS list_id, user_id AS item_id, round(abs(value) * 10000)::BIGINT AS a FROM events"),
    "priorities": lambda: _measure("SELECT o_orderpriority AS list_id, o_custkey AS item_id, round(o_totalprice * 100)::BIGINT AS a FROM orders"),
    "vectors": _vectors,
    "overlap": _overlap,
}
def _long(theta: float, share: float) -> str:
    """Overlap lists of the orders' ids; the overlap ends where a prefix holds the share of a list's mass."""
    masses = f"SELECT i, sum(pow(i, -{theta}::DOUBLE)) OVER (ORDER BY i) AS run FROM (SELECT unnest(range(1, (SELECT count(DISTINCT o_orderkey) FROM orders) + 1)) AS i)"
    return f"""masses AS MATERIALIZED ({masses}),
depth AS MATERIALIZED (SELECT greatest({w.K + 1}, min(i)) AS omega FROM masses WHERE run >= {share} * (SELECT max(run) FROM masses) - 1e-9),
""" + _overlap(w.K, "(SELECT omega FROM depth)", theta, "SELECT DISTINCT o_orderkey AS item_id FROM orders")


ENTRIES |= {name: (lambda t=theta, m=share: _long(t, m)) for name, (theta, share) in w.LONG.items()}
ZIPF = {"zipf03": 0.3, "zipf07": 0.7, "zipf10": 1.0}


FORMS = {"equidepth": "({n} - 1 - ((rnk - 1) * {n}) // count(*) OVER (PARTITION BY list_id))::INT", "log": f"greatest(0, {{n}} - 1 - floor(log2({UNITS}::DOUBLE / score_u) * {{n}} / 20))::INT"}


def postings(name: str, n: int = 100, form: str = "equiwidth") -> str:
    """CTEs up to postings (list_id, item_id, score_u, rnk, bucket)."""
    if form != "equiwidth":
        plain = re.sub(r"\bpostings AS MATERIALIZED", "wide_postings AS", postings(name, n))
        return f"{plain},\npostings AS MATERIALIZED (SELECT * REPLACE ({FORMS[form].format(n=n)} AS bucket) FROM wide_postings)"
    if name in ZIPF:
        return ENTRIES["text"]() + f""",
ranked AS (SELECT list_id, item_id, row_number() OVER (PARTITION BY list_id ORDER BY score_u DESC, item_id) AS rnk FROM entries),
rescored AS (SELECT list_id, item_id, rnk, greatest(1, floor(pow(rnk, -{ZIPF[name]}::DOUBLE) * {UNITS} + 0.5))::BIGINT AS score_u FROM ranked),
postings AS MATERIALIZED (SELECT list_id, item_id, score_u, rnk, ((score_u * {n} - 1) // {UNITS})::INT AS bucket FROM rescored)"""
    rank = "rnk" if name.startswith("overlap") else "row_number() OVER (PARTITION BY list_id ORDER BY score_u DESC, item_id)"
    return ENTRIES[name]() + f""",
postings AS MATERIALIZED (SELECT list_id, item_id, score_u, {rank} AS rnk, ((score_u * {n} - 1) // {UNITS})::INT AS bucket FROM entries)"""


def terms(queries: dict[int, tuple[str, ...]], k: int = w.K, weights: dict[str, int] | None = None, expanded: bool = False) -> str:
    """asked and terms; ``expanded`` adds the lists of highest lift to each query, about as many as it has, up to 18 in all."""
    rows = ", ".join(f"({q}, {k}, '{t}', {(weights or {}).get(t, 1)})" for q, ts in queries.items() for t in dict.fromkeys(ts))
    asked = f"asked(qid, k, list_id, weight) AS (VALUES {rows})"
    if expanded:
        asked = f"""plain(qid, k, list_id, weight) AS (VALUES {rows}),
sizes AS (SELECT qid, least({w.MOST_LISTS} - count(*), count(*) * (1 + qid % 4) // 2) AS extra FROM plain GROUP BY qid),
dfs AS (SELECT list_id, count(*) AS df FROM postings GROUP BY 1 HAVING count(*) >= 20),
its AS (SELECT DISTINCT qid, item_id FROM postings JOIN plain USING (list_id)),
met AS (SELECT qid, p.list_id, count(*) AS co FROM its JOIN postings p USING (item_id) WHERE (qid, p.list_id) NOT IN (SELECT (qid, list_id) FROM plain) GROUP BY 1, 2),
best AS (SELECT qid, list_id, row_number() OVER (PARTITION BY qid ORDER BY co * 1000000 // df DESC, df DESC, list_id) AS nth FROM met JOIN dfs USING (list_id)),
asked AS MATERIALIZED (SELECT * FROM plain UNION ALL SELECT qid, {k}, list_id, 1 FROM best JOIN sizes USING (qid) WHERE nth <= extra)"""
    return f"""{asked},
terms AS (SELECT qid, k, list_id, weight, count(*) OVER (PARTITION BY qid) AS m, sum(weight) OVER (PARTITION BY qid) AS total_weight FROM asked WHERE list_id IN (SELECT list_id FROM postings))"""


def sketch(cfg: Config, n: int = 100) -> str:
    width = UNITS // n
    what = {"mass": "sum_u", "docs": "freq"}.get(cfg.high_policy)
    if what:
        high = f"coalesce(sum({what}) OVER (PARTITION BY list_id ORDER BY bucket DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) < {cfg.high_share}::DOUBLE * sum({what}) OVER (PARTITION BY list_id)"
        chosen = f"chosen AS (SELECT *, {high} AS is_high FROM hist)"
    else:
        chosen = f"""lows AS (SELECT a.list_id, a.bucket AS lowest, sum(CASE WHEN b.bucket < a.bucket THEN b.sum_u ELSE 0 END) AS s, sum(CASE WHEN b.bucket < a.bucket THEN b.freq ELSE 0 END) AS f, sum(b.freq) AS n
  FROM hist a JOIN hist b USING (list_id) GROUP BY 1, 2),
devs AS (SELECT l.list_id, lowest, n, sum(CASE WHEN h.bucket < lowest THEN h.freq * abs(h.avg_u - (2 * s + f) // (2 * f)) ELSE 0 END) AS dev FROM lows l JOIN hist h USING (list_id) GROUP BY 1, 2, 3),
starts AS (SELECT list_id, max(lowest) AS lowest FROM devs WHERE dev <= {cfg.high_share * UNITS}::DOUBLE * n GROUP BY 1),
chosen AS (SELECT h.*, bucket >= coalesce(lowest, 0) AS is_high FROM hist h LEFT JOIN starts USING (list_id))"""
    bits = f"greatest(1, ceil(freq * {-cfg.h / math.log(1 - cfg.fpp_round1 ** (1 / cfg.h))!r}::DOUBLE))::BIGINT"
    if cfg.hist_form != "equiwidth":
        return f"""plain_hist AS (SELECT list_id, bucket, count(*) AS freq, sum(score_u)::BIGINT AS sum_u, max(score_u) AS ub_u, ((2 * sum(score_u) + count(*)) // (2 * count(*)))::BIGINT AS avg_u FROM postings GROUP BY 1, 2),
hist AS (SELECT *, coalesce(lag(ub_u) OVER (PARTITION BY list_id ORDER BY bucket), 0)::BIGINT AS lb_u FROM plain_hist),
{chosen},
sketch AS MATERIALIZED (SELECT *, CASE WHEN is_high THEN {bits} END AS bits FROM chosen)"""
    return f"""hist AS (SELECT list_id, bucket, bucket * {width}::BIGINT AS lb_u, (bucket + 1) * {width}::BIGINT AS ub_u, count(*) AS freq, sum(score_u)::BIGINT AS sum_u, ((2 * sum(score_u) + count(*)) // (2 * count(*)))::BIGINT AS avg_u FROM postings GROUP BY 1, 2),
{chosen},
sketch AS MATERIALIZED (SELECT *, CASE WHEN is_high THEN {bits} END AS bits FROM chosen)"""


def bits(cfg: Config, of: str = "postings") -> str:
    """spots (list_id, bucket, spot): the set positions of every high bucket's filter."""
    each = " UNION ".join(f"SELECT list_id, bucket, {family_hash_sql('item_id', i, 'bits')} AS spot FROM {of} JOIN (SELECT list_id, bucket, bits FROM sketch WHERE is_high) USING (list_id, bucket)" for i in range(cfg.h))
    return f"spots AS MATERIALIZED ({each})"


def probed(cfg: Config, keys: str) -> str:
    """Rows of ``keys`` (with list_id, bucket, item_id, bits) all of whose positions are set."""
    test = " AND ".join(f"EXISTS (SELECT 1 FROM spots s WHERE s.list_id = q.list_id AND s.bucket = q.bucket AND s.spot = {family_hash_sql('q.item_id', i, 'q.bits')})" for i in range(cfg.h))
    return f"SELECT * FROM {keys} q WHERE {test}"


def total(cfg: Config, score: str = "score_u") -> str:
    return {"sum": f"sum({score})", "wsum": f"sum(weight * {score})", "max": f"max({score})", "min": f"CASE WHEN count(*) = max(m) THEN min({score}) ELSE 0 END"}[cfg.agg]


def ranked(source: str) -> str:
    return f"SELECT qid, rank, item_id, total_u FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY total_u DESC, item_id) AS rank FROM {source}) WHERE rank <= k AND total_u > 0"


def explored(cfg: Config, n: int = 100) -> str:
    """known, missing, imputed, estimate, limits."""
    hit = {"avg": "avg_u", "ub": "ub_u", "lb": "lb_u"}[cfg.impute_hit]
    low = {"weighted_avg": "(2 * sum(sum_u) + sum(freq)) // (2 * sum(freq))", "zero": "0", "ub": "max(ub_u)", "lb": "min(lb_u)"}[cfg.impute_low]
    score = "coalesce(hit_u, low_u, 0)"
    capped = f"least({score}, coalesce(last_u, {score}), CASE WHEN hit_u IS NULL THEN coalesce(floor_u, {score}) ELSE {score} END)" if cfg.cap_imputed else score
    divisor = {"sum": "m", "wsum": "total_weight"}.get(cfg.agg, "1")
    cut_at = f"greatest(0, least({n - 1}, CASE WHEN t_hat * {n} - 1 < 0 THEN -1 ELSE (t_hat * {n} - 1) // (divisor * {UNITS}) END))"
    if cfg.hist_form != "equiwidth":
        cut_at = f"coalesce((SELECT min(s.bucket) FROM sketch s WHERE s.list_id = t.list_id AND s.ub_u * t.divisor > t.t_hat), {n - 1})"
    return f"""known AS MATERIALIZED (SELECT qid, k, list_id, weight, m, total_weight, item_id, score_u, bucket, rnk FROM postings JOIN terms USING (list_id) WHERE rnk <= k),
missing AS (SELECT s.qid, t.list_id, s.item_id FROM (SELECT DISTINCT qid, item_id FROM known) s JOIN terms t ON s.qid = t.qid WHERE NOT EXISTS (SELECT 1 FROM known x WHERE x.qid = s.qid AND x.list_id = t.list_id AND x.item_id = s.item_id)),
keys AS (SELECT qid, list_id, bucket, item_id, bits FROM missing JOIN (SELECT list_id, bucket, bits FROM sketch WHERE is_high) USING (list_id)),
hits AS (SELECT qid, list_id, item_id, max(bucket) AS bucket FROM ({probed(cfg, 'keys')}) GROUP BY 1, 2, 3),
valued AS (SELECT qid, hits.list_id, item_id, {hit} AS hit_u FROM hits JOIN sketch USING (list_id, bucket)),
lowest AS (SELECT list_id, {low} AS low_u FROM sketch WHERE NOT is_high GROUP BY 1),
lasts AS (SELECT qid, list_id, min(score_u) AS last_u FROM known GROUP BY 1, 2),
floors AS (SELECT list_id, min(lb_u) AS floor_u FROM sketch WHERE is_high GROUP BY 1),
imputed AS MATERIALIZED (SELECT qid, list_id, item_id, ({capped})::BIGINT AS score_u, hit_u IS NULL AS is_low FROM missing LEFT JOIN valued USING (qid, list_id, item_id) LEFT JOIN lowest USING (list_id) LEFT JOIN lasts USING (qid, list_id) LEFT JOIN floors USING (list_id)),
guessed AS (SELECT qid, k, item_id, {total(cfg)} AS total_u FROM (SELECT qid, list_id, item_id, score_u FROM known UNION ALL SELECT qid, list_id, item_id, score_u FROM imputed) JOIN terms USING (qid, list_id) GROUP BY 1, 2, 3),
estimate AS MATERIALIZED ({ranked('guessed')}),
limits AS MATERIALIZED (SELECT *, ({cut_at})::INT AS cut_bucket
  FROM (SELECT t.*, coalesce((SELECT total_u FROM estimate e WHERE e.qid = t.qid AND e.rank = t.k), 0)::BIGINT AS t_hat, {divisor}::BIGINT AS divisor FROM terms t) t)"""


def final(cfg: Config, parts: list[str]) -> str:
    """result (qid, rank, item_id, total_u)."""
    pairs = " UNION ALL ".join(f"SELECT qid, list_id, item_id, score_u FROM {p}" for p in parts)
    return f"""once AS (SELECT qid, list_id, item_id, max(score_u) AS score_u FROM ({pairs}) GROUP BY 1, 2, 3),
totals AS (SELECT qid, k, item_id, {total(cfg)} AS total_u FROM once JOIN terms USING (qid, list_id) GROUP BY 1, 2, 3),
result AS MATERIALIZED ({ranked('totals')})"""


def exact(cfg: Config = Config()) -> str:
    """truth (qid, rank, item_id, total_u)."""
    return f"""all_totals AS (SELECT qid, k, item_id, {total(cfg)} AS total_u FROM postings JOIN terms USING (list_id) GROUP BY 1, 2, 3),
truth AS MATERIALIZED ({ranked('all_totals')})"""


ABOVE = "score_u * divisor > t_hat"
FILLS = "fills AS (SELECT qid, list_id, item_id, score_u FROM imputed i WHERE NOT EXISTS (SELECT 1 FROM found f WHERE f.qid = i.qid AND f.list_id = i.list_id AND f.item_id = i.item_id))"


def two(cfg: Config) -> str:
    found = f"found AS MATERIALIZED (SELECT qid, list_id, item_id, score_u, rnk, k FROM postings JOIN limits USING (list_id) WHERE {ABOVE}{'' if cfg.resend else ' AND rnk > k'}),\n"
    if cfg.final_fill == "sketch":
        return f"{found}{FILLS},\n" + final(cfg, ["known", "found", "fills"])
    return found + final(cfg, ["known", "found"])


def reduced(cfg: Config) -> str:
    """found, scores, lengths, marks."""
    test = "bucket >= cut_bucket AND rnk > k" if cfg.candidate_scope == "unsent" else ABOVE
    return f"""found AS MATERIALIZED (SELECT qid, list_id, item_id, score_u, bucket, rnk, k FROM postings JOIN limits USING (list_id) WHERE {test}),
scores AS MATERIALIZED (SELECT e.qid, list_id, item_id, score_u FROM estimate e JOIN (SELECT qid, list_id FROM terms) t ON e.qid = t.qid JOIN postings USING (list_id, item_id)),
lengths AS MATERIALIZED (SELECT qid, size, greatest(1, ceil(size * {cfg.lf!r}::DOUBLE))::BIGINT AS b FROM
  (SELECT qid, coalesce(max(c), 0) AS size FROM (SELECT DISTINCT qid FROM terms) LEFT JOIN (SELECT qid, list_id, count(*) AS c FROM found GROUP BY 1, 2) USING (qid) GROUP BY 1)),
marks AS MATERIALIZED (SELECT qid, list_id, {family_hash_sql('item_id', PLACE, 'b')} AS pos, max(bucket) AS bucket FROM found JOIN lengths USING (qid) GROUP BY 1, 2, 3)"""


def bettered(cfg: Config) -> str:
    """better: limits whose k-th total follows the true scores that came with the maps."""
    return f"""truer AS (SELECT qid, k, item_id, {total(cfg)} AS total_u FROM (SELECT qid, list_id, item_id, score_u FROM known UNION SELECT qid, list_id, item_id, score_u FROM scores) JOIN terms USING (qid, list_id) GROUP BY 1, 2, 3),
truest AS MATERIALIZED ({ranked('truer')}),
better AS MATERIALIZED (SELECT * REPLACE (coalesce((SELECT total_u FROM truest e WHERE e.qid = limits.qid AND e.rank = limits.k), 0)::BIGINT AS t_hat) FROM limits)"""


def columns(cfg: Config) -> str:
    """cols (qid, pos)."""
    limits = "better" if cfg.refine_estimate else "limits"
    if cfg.column_rule in ("count", "majority"):
        least = str(cfg.count) if cfg.column_rule == "count" else "m // 2 + 1"
        return f"cols AS (SELECT qid, pos FROM marks JOIN (SELECT DISTINCT qid, m FROM limits) USING (qid) GROUP BY qid, pos, m HAVING count(*) >= {least})"
    if cfg.column_rule == "weighted":
        mid = "((lb_u + ub_u) / 2)::DOUBLE"
        mean = "sum(sum_u) // sum(freq)"
        if cfg.weight_of_mark == "max":
            bounds = "SELECT qid, list_id, pos, last_u AS bound FROM marks JOIN lasts USING (qid, list_id)"
        else:
            sd = f" + floor(sqrt(greatest(0.0, sum(freq * {mid} * {mid}) / sum(freq) - pow(sum(freq * {mid}) / sum(freq), 2))) * {cfg.mark_z}::DOUBLE)::BIGINT" if cfg.weight_of_mark == "sd" else ""
            bounds = f"SELECT qid, list_id, pos, mark_u AS bound FROM marks JOIN (SELECT list_id, ({mean}){sd} AS mark_u FROM sketch GROUP BY 1) USING (list_id)"
    else:
        bounds = f"SELECT qid, list_id, pos, {cfg.column_rule}_u AS bound FROM marks JOIN sketch USING (list_id, bucket)"
    if cfg.credit_known:
        own = f"SELECT qid, list_id, {family_hash_sql('item_id', PLACE, 'b')} AS pos, score_u AS bound FROM (SELECT qid, list_id, item_id, score_u FROM known UNION SELECT qid, list_id, item_id, score_u FROM scores) JOIN lengths USING (qid)"
        bounds = f"SELECT qid, list_id, pos, max(bound) AS bound FROM ({bounds} UNION ALL {own}) GROUP BY 1, 2, 3"
    test = {"max": "max(bound) > t_hat", "min": "count(*) = m AND min(bound) > t_hat"}.get(cfg.agg)
    if test is None:
        hidden = " + (m - count(*)) * (t_hat // divisor)" if cfg.empty_bound == "cut" else ""
        test = f"sum(bound{' * weight' if cfg.agg == 'wsum' else ''}){hidden} > t_hat"
    return f"cols AS (SELECT qid, pos FROM ({bounds}) JOIN (SELECT qid, list_id, weight, m, t_hat, divisor FROM {limits}) USING (qid, list_id) GROUP BY qid, pos, m, t_hat, divisor HAVING {test})"


def three(cfg: Config) -> str:
    better = f"{bettered(cfg)},\n" if cfg.refine_estimate else ""
    return f"""{reduced(cfg)},
{better}{columns(cfg)},
kept AS MATERIALIZED (SELECT f.* FROM found f JOIN lengths USING (qid) WHERE (f.qid, {family_hash_sql('item_id', PLACE, 'b')}) IN (SELECT (qid, pos) FROM cols)),
{final(cfg, ['known', 'scores', 'kept'])}"""


def priced(cfg: Config) -> str:
    """priced (method, qid, m, bytes) of both sketch methods and of shipping all; follows ``three``."""
    size, bits_ = cfg.sizes, cell_bits(cfg.n_buckets, cfg.map_kind)
    n = lambda rows: f"(SELECT count(*) FROM {rows} x WHERE x.qid = per.qid)"
    return f"""shape AS (SELECT qid, k, m, list_id, sum(is_high::INT) AS high, sum((NOT is_high)::INT) AS low, coalesce(sum(bits), 0) AS bits, sum(freq) AS n FROM terms JOIN sketch USING (list_id) GROUP BY 1, 2, 3, 4),
per AS MATERIALIZED (SELECT qid, k, m, count(*) AS lists, sum(n) AS n, sum({size.term + size.number} + high * {4 * size.number} + ceil(bits / 8::DOUBLE) + low * {2 * size.number}) AS described FROM shape GROUP BY 1, 2, 3),
sent2 AS (SELECT qid FROM postings JOIN limits USING (list_id) WHERE {ABOVE}),
priced AS (SELECT 'ship_all' AS method, qid, m, (n * {size.pair} + lists * {size.term + size.number})::DOUBLE AS bytes FROM per
  UNION ALL SELECT 'sketch2', qid, m, (described + lists * {size.number} + ({n('known')} + {n('sent2')}) * {size.pair})::DOUBLE FROM per
  UNION ALL SELECT 'sketch3', qid, m, (described + lists * ((k + 2) * {size.number} + ceil(b * {bits_} / 8::DOUBLE) + least(ceil(b / 8::DOUBLE), {n('cols')} * {size.column})) + ({n('known')} + {n('scores')} + {n('kept')}) * {size.pair})::DOUBLE FROM per JOIN lengths USING (qid))"""


def case(name: str, cfg: Config = Config(), k: int = w.K, queries: dict | None = None, weights: dict[str, int] | None = None, filters: bool = True, expanded: bool = False) -> str:
    """Everything before a method's own steps."""
    steps = [postings(name, cfg.n_buckets, cfg.hist_form), terms(queries or w.COLLECTIONS[name][1], k, weights, expanded), sketch(cfg, cfg.n_buckets)]
    if filters:
        # only the lists that a query names are filtered in: others are never probed
        steps.append("own_postings AS (SELECT * FROM postings WHERE list_id IN (SELECT list_id FROM terms))")
        steps += [bits(cfg, "own_postings"), explored(cfg, cfg.n_buckets)]
    return "WITH RECURSIVE " + ",\n".join(steps)


def uniform() -> str:
    """known, t1, wide (round two's pairs), partials, survivors, fetched."""
    return f"""known AS (SELECT qid, k, m, list_id, item_id, score_u, rnk FROM postings JOIN terms USING (list_id) WHERE rnk <= k),
p1 AS (SELECT qid, k, item_id, sum(score_u) AS total_u FROM known GROUP BY 1, 2, 3),
t1 AS (SELECT DISTINCT qid, k, m, coalesce((SELECT total_u FROM ({ranked('p1')}) r WHERE r.qid = terms.qid AND r.rank = terms.k), 0) AS t1 FROM terms),
found AS MATERIALIZED (SELECT qid, k, list_id, item_id, score_u, rnk FROM postings JOIN terms USING (list_id) JOIN (SELECT qid, t1 FROM t1) USING (qid) WHERE score_u * m >= t1),
pairs AS MATERIALIZED (SELECT qid, list_id, item_id, score_u FROM known UNION SELECT qid, list_id, item_id, score_u FROM found),
partials AS (SELECT qid, t1.k AS k, m, t1, item_id, sum(score_u) AS total_u, count(*) AS there FROM pairs JOIN t1 USING (qid) GROUP BY 1, 2, 3, 4, 5),
second AS MATERIALIZED ({ranked('partials')}),
t2 AS (SELECT qid, coalesce((SELECT total_u FROM second s WHERE s.qid = t1.qid AND s.rank = t1.k), 0) AS t2 FROM t1),
survivors AS (SELECT qid, item_id FROM partials JOIN t2 USING (qid) WHERE total_u * m + (m - there) * t1 >= t2 * m),
looked AS (SELECT s.qid, t.list_id, s.item_id FROM survivors s JOIN terms t ON s.qid = t.qid WHERE NOT EXISTS (SELECT 1 FROM pairs p WHERE p.qid = s.qid AND p.list_id = t.list_id AND p.item_id = s.item_id))"""


def threshold_test(batch: str) -> str:
    """stops (qid, stop): the first round whose threshold at most equals the k-th best total seen."""
    return f"""mine AS MATERIALIZED (SELECT qid, k, m, list_id, item_id, score_u, rnk, (rnk + {batch} - 1) // ({batch}) AS r FROM postings JOIN terms USING (list_id)),
lens AS (SELECT qid, k, list_id, max(rnk) AS n FROM mine GROUP BY 1, 2, 3),
rounds AS (SELECT qid, k, unnest(range(1, (SELECT max((n + {batch} - 1) // ({batch})) FROM lens x WHERE x.qid = q.qid) + 1)) AS r FROM (SELECT DISTINCT qid, k FROM terms) q),
thr AS MATERIALIZED (SELECT rounds.qid, rounds.r, sum(CASE WHEN rounds.r * ({batch}) >= n THEN 0 ELSE score_u END) AS t FROM rounds JOIN lens USING (qid, k) LEFT JOIN mine ON mine.qid = rounds.qid AND mine.list_id = lens.list_id AND mine.rnk = rounds.r * ({batch}) GROUP BY 1, 2),
items AS MATERIALIZED (SELECT qid, k, item_id, sum(score_u) AS total_u, min(r) AS r0 FROM mine GROUP BY 1, 2, 3),
early AS (SELECT qid, k, item_id, total_u, greatest(r0, (SELECT min(r) FROM thr WHERE thr.qid = items.qid AND thr.t <= items.total_u)) AS e FROM items),
stops AS MATERIALIZED (SELECT q.qid, coalesce((SELECT e FROM (SELECT e, row_number() OVER (ORDER BY e) AS nth FROM early x WHERE x.qid = q.qid AND e IS NOT NULL) WHERE nth = q.k), (SELECT max(r) FROM rounds x WHERE x.qid = q.qid)) AS stop FROM (SELECT DISTINCT qid, k FROM terms) q)"""


def tagged(sql: str, tag: str) -> str:
    """``sql`` with the names of its own steps ending in ``tag``, so that several methods' steps stand in one statement."""
    own = re.findall(r"(?m)^(\w+) AS (?:MATERIALIZED )?\(", sql)
    return re.sub(rf"\b({'|'.join(own)})\b(?!\()", rf"\1{tag}", sql)


def traced(cfg: Config = Config()) -> str:
    """trace (method, qid, round, list_id, up, kind, units, bytes, sorted_acc, random_acc) of all methods, after ``case``; with result_2, result_3, second_u and truth."""
    z, bits_ = cfg.sizes, cell_bits(cfg.n_buckets, cfg.map_kind)
    n = lambda rows, test="true": f"(SELECT count(*) FROM {rows} x WHERE x.qid = t.qid AND x.list_id = t.list_id AND {test})"

    def say(method: str, round_: int, up: bool, kind: str, units: str, size: str, sorted_: str = "0", random_: str = "0", source: str = "shape t") -> str:
        return f"SELECT '{method}' AS method, t.qid, {round_} AS round, t.list_id, {up} AS up, '{kind}' AS kind, ({units})::BIGINT AS units, ({size})::DOUBLE AS bytes, ({sorted_})::BIGINT AS sorted_acc, ({random_})::BIGINT AS random_acc FROM {source}"

    def first(method: str) -> list[str]:
        return [
            say(method, 1, False, "start", "1", str(z.term + z.number)), say(method, 1, True, "topk", n("known"), f"{n('known')} * {z.pair}", n("known")),
            say(method, 1, True, "high_bucket", "high", f"high * {4 * z.number} + ceil(bits / 8::DOUBLE)"), say(method, 1, True, "low_bucket", "low", f"low * {2 * z.number}"),
        ]

    with_b = "shape t JOIN lengths_3 USING (qid)"
    columns_ = "(SELECT count(*) FROM cols_3 x WHERE x.qid = t.qid)"
    rows = [
        say("ship_all", 1, False, "start", "1", str(z.term + z.number)), say("ship_all", 1, True, "pairs", "n", f"n * {z.pair}", "n"),
        *first("sketch2"), say("sketch2", 2, False, "cut", "1", str(z.number)), say("sketch2", 2, True, "pairs", n("found_2"), f"{n('found_2')} * {z.pair}", n("found_2", "x.rnk > x.k")),
        *first("sketch3"),
        say("sketch3", 2, False, "estimate", "k", f"(k + 2) * {z.number}"), say("sketch3", 2, True, "bitmap", "b", f"ceil(b * {bits_} / 8::DOUBLE)", n("found_3", "x.rnk > x.k"), source=with_b),
        say("sketch3", 2, True, "true_scores", n("scores_3"), f"{n('scores_3')} * {z.pair}", "0", n("scores_3")),
        say("sketch3", 3, False, "columns", columns_, f"least(ceil(b / 8::DOUBLE), {columns_} * {z.column})", source=with_b), say("sketch3", 3, True, "pairs", n("kept_3"), f"{n('kept_3')} * {z.pair}"),
    ]
    for method in ("uniform2", "uniform3"):
        rows += [
            say(method, 1, False, "start", "1", str(z.term + z.number)), say(method, 1, True, "topk", n("known_u"), f"{n('known_u')} * {z.pair}", n("known_u")),
            say(method, 2, False, "cut", "1", str(z.number)), say(method, 2, True, "pairs", n("found_u"), f"{n('found_u')} * {z.pair}", n("found_u", "x.rnk > x.k")),
        ]
    rows += [say("uniform3", 3, False, "probe", n("looked_u"), f"{n('looked_u')} * {z.number}"), say("uniform3", 3, True, "true_scores", n("looked_u"), f"{n('looked_u')} * {z.number}", "0", n("looked_u"))]
    rows += [
        say("batched_ta", 1, False, "start", "1", str(z.term + z.number)),
        f"SELECT 'batched_ta', qid, r, list_id, true, 'batch', count(*), count(*) * {z.pair}::DOUBLE, count(*), 0 FROM got GROUP BY qid, list_id, r",
        f"SELECT 'batched_ta', qid, r0, list_id, true, 'probe', count(*), count(*) * {2 * z.number}::DOUBLE, 0, count(*) FROM looked GROUP BY qid, list_id, r0",
    ]
    return f"""shape AS MATERIALIZED (SELECT qid, k, m, list_id, sum(is_high::INT) AS high, sum((NOT is_high)::INT) AS low, coalesce(sum(bits), 0) AS bits, sum(freq) AS n FROM terms JOIN sketch USING (list_id) GROUP BY 1, 2, 3, 4),
{exact(cfg)},
{tagged(two(cfg), '_2')},
{tagged(three(cfg), '_3')},
{tagged(uniform(), '_u')},
{tagged(threshold_test('k'), '_b')},
got AS MATERIALIZED (SELECT x.* FROM mine_b x JOIN stops_b USING (qid) WHERE rnk <= k * stop),
seen AS (SELECT qid, item_id, r0 FROM items_b JOIN stops_b USING (qid) WHERE r0 <= stop),
looked AS (SELECT s.qid, s.r0, t.list_id FROM seen s JOIN terms t ON s.qid = t.qid LEFT JOIN got g ON g.qid = s.qid AND g.item_id = s.item_id AND g.list_id = t.list_id WHERE g.r IS NULL OR g.r > s.r0),
trace AS MATERIALIZED ({' UNION ALL '.join(rows)})"""


def timed(clock: Clock = Clock(), sizes: Sizes = Sizes(), site: str = "list_id") -> str:
    """times (method, ms) from trace."""
    over = f"greatest(0, sum(bytes) - {clock.packet}) * {8 * 1000 / clock.bits_per_s}"
    return f"""site_times AS (SELECT method, qid, round, {site} AS site, sum(units) FILTER (up) AS got,
  CASE WHEN sum(bytes) > 0 THEN {clock.round_trip_ms} + {over} ELSE 0 END + (sum(random_acc) + max((sorted_acc > 0)::INT)) * {clock.seek_ms} + sum(sorted_acc) * {sizes.pair} / {clock.disk_bytes_per_s / 1000} + (sum(sorted_acc) + sum(random_acc)) * {clock.cpu_ms_per_entry} AS ms FROM trace GROUP BY 1, 2, 3, 4),
round_times AS (SELECT method, qid, round, max(ms) + coalesce(sum(got), 0) * {clock.cpu_ms_per_entry} AS ms FROM site_times GROUP BY 1, 2, 3),
times AS (SELECT method, sum(ms)::DOUBLE AS ms FROM round_times GROUP BY 1)"""


ACCESSES = """counted AS (SELECT method, sum(s)::BIGINT AS sorted_acc, sum(r)::BIGINT AS random_acc, sum(p)::BIGINT AS probe_acc, sum(rounds)::BIGINT AS rounds FROM
  (SELECT method, qid, sum(sorted_acc) AS s, sum(random_acc) AS r, sum(CASE WHEN kind = 'true_scores' AND round = 2 THEN 0 ELSE random_acc END) AS p, max(round) AS rounds FROM trace GROUP BY 1, 2) GROUP BY 1)"""


def judged(k: int = w.K) -> str:
    """answers (method, qid, rank, item_id, total_u) and marks (method, recall, score_error, footrule), means over queries."""
    gone = k + 1
    return f"""answers AS (SELECT 'sketch2' AS method, * FROM result_2 UNION ALL SELECT 'sketch3', * FROM result_3 UNION ALL SELECT 'uniform2', * FROM second_u UNION ALL SELECT 'uniform3', * FROM truth UNION ALL SELECT 'batched_ta', * FROM truth),
wanted AS (SELECT method, truth.* FROM truth, (SELECT DISTINCT method FROM answers)),
caught AS (SELECT t.method, t.qid, count(r.item_id) / count(*)::DOUBLE AS recall FROM wanted t LEFT JOIN answers r ON r.method = t.method AND r.qid = t.qid AND r.item_id = t.item_id GROUP BY 1, 2),
errors AS (SELECT t.method, t.qid, sum(abs(t.total_u - coalesce(r.total_u, 0))) / count(*) / min(t.total_u)::DOUBLE AS score_error FROM wanted t LEFT JOIN answers r ON r.method = t.method AND r.qid = t.qid AND r.rank = t.rank GROUP BY 1, 2),
moved AS (SELECT coalesce(t.method, r.method) AS method, coalesce(t.qid, r.qid) AS qid, sum(abs(coalesce(t.rank, {gone}) - coalesce(r.rank, {gone}))) / {k}::DOUBLE AS footrule FROM wanted t FULL JOIN answers r ON r.method = t.method AND r.qid = t.qid AND r.item_id = t.item_id GROUP BY 1, 2),
marks AS (SELECT method, avg(recall) AS recall, avg(score_error) AS score_error, avg(footrule) AS footrule FROM caught JOIN errors USING (method, qid) JOIN moved USING (method, qid) GROUP BY 1)"""


def report(name: str, cfg: Config = Config(), expanded: bool = False) -> str:
    return f"""{case(name, cfg, expanded=expanded)},
{traced(cfg)},
{timed(cfg.clock, cfg.sizes)},
{ACCESSES},
{judged()},
costs AS (SELECT method, sum(bytes) AS bytes FROM trace GROUP BY 1)
SELECT '{name}{"_expanded" if expanded else ""}' AS workload, method, bytes, round(ms, 3) AS ms, round(recall, 6) AS recall, round(score_error, 6) AS score_error, round(footrule, 6) AS footrule, sorted_acc, random_acc, probe_acc
FROM costs JOIN times USING (method) JOIN counted USING (method) JOIN marks USING (method)"""
