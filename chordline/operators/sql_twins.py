"""The registered queries' twins in DuckDB SQL, assembled from named parts."""

from __future__ import annotations

from ..params import SELECTIVE, TINY, lossless_params
from ..params import SMALL as P

N_PARTS, N_QUERIES, Q_LEN, K, JITTER, PER_SERIES = 4, 50, 160, 10, 200, 10
LOSSLESS = lossless_params(8, 64, 16, 2)
EPS = 2_000_000.0
MEAN_WIDTH = 100_000
W = P.window


def _filter(p) -> str:
    return "[" + ", ".join(map(str, p.filter)) + "]::DOUBLE[]"


def _walk(table: str, key: str, order: str, step: str) -> str:
    return f"""SELECT CAST({key} AS VARCHAR) AS series_id, row_number() OVER w - 1 AS pos, CAST(sum({step}) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS x
FROM {table} WINDOW w AS (PARTITION BY {key} ORDER BY {order})"""


PRICE = "CAST(floor(l_extendedprice) AS BIGINT) - 53000"
CENTS = "CAST(round(value * 100) AS BIGINT) - 5000"
LETTER = "(instr('abcdefghijklmnopqrstuvwxyz', ch) % 5) - 2"


def _loads(p) -> str:
    return f"list_transform(range({p.signature}), lambda b: len(list_filter(codes, lambda c: least(c // {p.bin_width}, {p.signature - 1}) = b)))"


def _signed(src: str, ids: str, p=P) -> str:
    """Windows (ids, vals) -> ids, bits, codes, loads, sig."""
    weights = "[" + ", ".join(str(1 << (p.gram - 1 - t)) for t in range(p.gram)) + "]"
    if p.bin_hash == "polynomial":
        own = f"list_filter(codes, lambda c: least(c // {p.bin_width}, {p.signature - 1}) = b)"
        entry = f"CAST(coalesce(list_sum(list_transform({own}, lambda c: {list(p.powers)}[c - b * {p.bin_width} + 1])), 0) AS BIGINT) % {p.z}"
    else:
        width = f"CASE WHEN b = {p.signature - 1} THEN {p.bin_positions(p.signature - 1)} ELSE {p.bin_width} END"
        entry = f"({p.a} * loads[b + 1] + {p.f} * ({width})) % {p.z}"
    total = "0" if p.normalize == "none" else f"CAST(list_sum(vals) AS DOUBLE) * {sum(p.filter)}"
    scale = "" if p.normalize == "none" else f" * {p.window}"
    return f"""SELECT *, list_transform(range({p.signature}), lambda b: {entry}) AS sig FROM (
SELECT *, {_loads(p)} AS loads FROM (
SELECT *, list_transform(range({p.n_grams}), lambda j: CAST(list_dot_product(bits[j + 1 : j + {p.gram}]::DOUBLE[], {weights}::DOUBLE[]) AS BIGINT)) AS codes FROM (
SELECT {ids}, list_transform(range({p.n_bits}), lambda z: CASE WHEN list_dot_product(vals[z * {p.step} + 1 : z * {p.step} + {p.filter_len}]::DOUBLE[], {_filter(p)}){scale} >= {total} THEN 1 ELSE 0 END) AS bits FROM {src})))"""


def _keys(src: str, ids: str, p=P) -> str:
    r = p.rows
    total = lambda col: " + ".join(f"{col}[{r} * t + {i + 1}]" for i in range(r))
    return f"SELECT {ids}, CAST(t AS INT) AS table_id, CAST(({total('sig')}) % {p.prime} AS BIGINT) AS bucket FROM (SELECT *, unnest(range({p.bands})) AS t FROM {src}) WHERE {total('loads') if p.skip_empty else 1} > 0"


def _dist(where: str) -> str:
    return f"""SELECT c.query_id, c.series_id, CAST(c.start AS BIGINT) AS start, CAST(list_sum(list_transform(range(1, len(q.q) + 1), lambda i: (s.vals[c.start + i] - q.q[i]) * (s.vals[c.start + i] - q.q[i]))) AS BIGINT) AS dist2
FROM {where} c JOIN series s USING (series_id) JOIN queries q ON q.query_id = c.query_id"""


def _top(src: str, k: int = K) -> str:
    return f"""SELECT query_id, CAST(rank AS INT) AS rank, series_id, start, round(sqrt(CAST(dist2 AS DOUBLE)), 6) AS dist FROM (
SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY dist2, TRY_CAST(series_id AS BIGINT) NULLS FIRST, series_id, start) AS rank FROM {src}) WHERE rank <= {k}"""


def parts(P, series: str | None, jitter: int = JITTER, min_hits: int = 1) -> dict[str, str]:
    return {
        "walk": _walk("lineitem", "l_suppkey", "l_shipdate, l_orderkey, l_linenumber, l_extendedprice", PRICE),
        "series": series or "SELECT series_id, count(*) AS n, list(x ORDER BY pos) AS vals FROM walk GROUP BY series_id",
        "lay": f"SELECT CAST(CAST(series_id AS BIGINT) % {N_PARTS} AS INT) AS part_id, CAST(row_number() OVER (PARTITION BY CAST(series_id AS BIGINT) % {N_PARTS} ORDER BY CAST(series_id AS BIGINT)) - 1 AS INT) AS slot, series_id, n FROM series",
        "chunks": f"SELECT series_id, CAST(i AS INT) AS chunk_no, vals[i * {W} + 1 : (i + 1) * {W}] AS vals FROM (SELECT *, unnest(range(n // {W})) AS i FROM series)",
        "signed": _signed("chunks", "series_id, chunk_no", P),
        "keys": _keys("signed", "series_id, chunk_no", P),
        "local_ix": "SELECT k.series_id, part_id, slot, chunk_no, table_id, bucket FROM keys k JOIN lay USING (series_id)",
        "gix": "SELECT table_id, bucket, list(DISTINCT part_id ORDER BY part_id) AS parts FROM local_ix GROUP BY table_id, bucket",
        "picked": f"SELECT series_id, CAST(('0x' || substr(key, 1, 8))::BIGINT % (n - {Q_LEN} + 1) AS INT) AS start, key FROM (SELECT series_id, n, md5(series_id || ':' || i) AS key FROM series, range({PER_SERIES}) t(i) WHERE n >= {Q_LEN}) ORDER BY key LIMIT {N_QUERIES}",
        "queries": f"SELECT 'q' || (row_number() OVER (ORDER BY key) - 1) AS query_id, p.series_id, p.start, list_transform(range({Q_LEN}), lambda i: s.vals[p.start + i + 1] + ((p.start + i) * 7919 % 101 - 50) * {jitter}) AS q FROM picked p JOIN series s USING (series_id)",
        "qwin": f"SELECT query_id, CAST(o AS INT) AS \"offset\", q[o + 1 : o + {W}] AS vals FROM (SELECT *, unnest(range({Q_LEN - W + 1})) AS o FROM queries)",
        "qsigned": _signed("qwin", 'query_id, "offset"', P),
        "qkeys": _keys("qsigned", 'query_id, "offset"', P),
        "cand": f'SELECT query_id, k.series_id, CAST(k.chunk_no AS BIGINT) * {W} - q."offset" AS start, count(*) AS hits FROM keys k JOIN qkeys q USING (table_id, bucket) JOIN series s ON s.series_id = k.series_id WHERE k.chunk_no * {W} - q."offset" >= 0 AND k.chunk_no * {W} - q."offset" + {Q_LEN} <= s.n GROUP BY ALL HAVING count(*) >= {min_hits}',
        "ewin": f"SELECT series_id, CAST(i AS INT) AS chunk_no, vals[i + 1 : i + {W}] AS vals FROM (SELECT *, unnest(range(n - {W} + 1)) AS i FROM series WHERE n >= {W})",
        "esigned": _signed("ewin", "series_id, chunk_no", P),
        "ekeys": _keys("esigned", "series_id, chunk_no", P),
        "ecand": f'SELECT query_id, k.series_id, CAST(k.chunk_no AS BIGINT) - q."offset" AS start, count(*) AS hits FROM ekeys k JOIN qkeys q USING (table_id, bucket) JOIN series s ON s.series_id = k.series_id WHERE k.chunk_no - q."offset" >= 0 AND k.chunk_no - q."offset" + {Q_LEN} <= s.n GROUP BY ALL',
        "edist": _dist("ecand"),
        "everywhere": f"SELECT query_id, s.series_id, unnest(range(n - {Q_LEN} + 1)) AS start FROM series s, queries WHERE n >= {Q_LEN}",
        "dist": _dist("cand"),
        "alldist": _dist("everywhere"),
        "approx": _top("dist"),
        "exact": _top("alldist"),
        "totals": f"SELECT series_id, pos AS start, total FROM (SELECT series_id, pos, CAST(sum(x) OVER w AS BIGINT) AS total, count(*) OVER w AS c FROM walk WINDOW w AS (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {W - 1} FOLLOWING)) WHERE c = {W}",
        "mean_ix": f"SELECT series_id, mean_bucket, min(start) AS lo, max(start) AS hi FROM (SELECT *, start - row_number() OVER (PARTITION BY series_id, mean_bucket ORDER BY start) AS run FROM (SELECT *, CAST(floor(total / {W * MEAN_WIDTH}.0::DOUBLE) AS BIGINT) AS mean_bucket FROM totals)) GROUP BY series_id, mean_bucket, run",
        "qmeans": f"SELECT query_id, CAST(i AS INT) AS i, len(q) // {W} AS parts, CAST(list_sum(q[i * {W} + 1 : (i + 1) * {W}]) AS BIGINT) AS total FROM (SELECT *, unnest(range(len(q) // {W})) AS i FROM queries)",
        "probed": f"SELECT query_id, i, CAST(parts AS INT) AS parts, series_id, lo - i * {W} AS lo, hi - i * {W} AS hi FROM qmeans JOIN mean_ix ON mean_bucket BETWEEN floor((total / {W}.0::DOUBLE - {EPS} / sqrt({W}.0::DOUBLE)) / {MEAN_WIDTH}.0::DOUBLE) AND floor((total / {W}.0::DOUBLE + {EPS} / sqrt({W}.0::DOUBLE)) / {MEAN_WIDTH}.0::DOUBLE)",
        "gramw": "SELECT series_id, chunk_no, gram, count(*) AS weight FROM (SELECT series_id, chunk_no, unnest(codes) AS gram FROM signed) GROUP BY ALL",
        "ev": f"SELECT CAST(event_type AS VARCHAR) AS event_type, epoch_us(ts) AS us, event_id, user_id, {CENTS} + 5000 AS cents FROM events",
        "letters": f"SELECT CAST(doc_id AS VARCHAR) AS series_id, i - 1 AS pos, {LETTER} AS step FROM (SELECT doc_id, lower(text)[i] AS ch, i FROM (SELECT doc_id, text, unnest(range(1, length(lower(text)) + 1)) AS i FROM documents WHERE doc_id % 20 = 0))",
    }

_NEEDS: dict[str, list[str]] = {
    "series": ["walk"], "lay": ["series"], "chunks": ["series"], "signed": ["chunks"], "keys": ["signed"], "local_ix": ["keys", "lay"], "gix": ["local_ix"],
    "picked": ["series"], "queries": ["picked", "series"], "qwin": ["queries"], "qsigned": ["qwin"], "qkeys": ["qsigned"], "cand": ["keys", "qkeys", "series"],
    "ewin": ["series"], "esigned": ["ewin"], "ekeys": ["esigned"], "ecand": ["ekeys", "qkeys", "series"], "edist": ["ecand", "queries"],
    "everywhere": ["series", "queries"], "dist": ["cand", "queries"], "alldist": ["everywhere", "queries"], "approx": ["dist"], "exact": ["alldist"],
    "totals": ["walk"], "mean_ix": ["totals"], "qmeans": ["queries"], "probed": ["qmeans", "mean_ix"], "gramw": ["signed"],
}


def using(select: str, *names: str, p=P, series: str | None = None, jitter: int = JITTER, min_hits: int = 1) -> str:
    """select with the named parts, and all that they need, in front; series replaces the supplier walks."""
    order: list[str] = []
    text = parts(p, series, jitter, min_hits)

    def visit(n: str) -> None:
        for m in _NEEDS.get(n, []) if n != "series" or series is None else []:
            visit(m)
        if n not in order:
            order.append(n)

    for n in names:
        visit(n)
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({text[n]})" for n in order) + "\n" + select


LETTER_SERIES = "SELECT series_id, count(*) AS n, list(CAST(step AS BIGINT) ORDER BY pos) AS vals FROM (SELECT CAST(doc_id AS VARCHAR) AS series_id, i - 1 AS pos, (instr('abcdefghijklmnopqrstuvwxyz', lower(text)[i]) % 5) - 2 AS step FROM (SELECT doc_id, text, unnest(range(1, length(lower(text)) + 1)) AS i FROM documents)) GROUP BY series_id"
EVENT_SERIES = "SELECT series_id, count(*) AS n, list(x ORDER BY pos) AS vals FROM (" + _walk("events", "event_type", "ts, event_id", CENTS) + ") GROUP BY series_id"
GENERATED = 20
#: (bands, rows) of the collision curve.
CURVE = ((4, 2), (16, 2), (32, 8))


#: Weighted Jaccard of every window and the next one of its series.
JACCARD = "SELECT id, round(sum(least(x, y)) / sum(greatest(x, y))::DOUBLE, 6) AS jaccard FROM (SELECT coalesce(a.id, b.id) AS id, coalesce(a.weight, 0) AS x, coalesce(b.weight, 0) AS y FROM (SELECT series_id || '/' || chunk_no AS id, gram, weight FROM gramw g WHERE chunk_no + 1 IN (SELECT chunk_no FROM signed h WHERE h.series_id = g.series_id)) a FULL JOIN (SELECT series_id || '/' || (chunk_no - 1) AS id, gram, weight FROM gramw WHERE chunk_no > 0) b ON a.id = b.id AND a.gram = b.gram) GROUP BY id"


def twins() -> dict[str, str]:
    t = TINY
    tiny_chunks = f"(SELECT series_id, CAST(i AS INT) AS chunk_no, vals[i * {t.window} + 1 : (i + 1) * {t.window}] AS vals FROM (SELECT *, unnest(range(n // {t.window})) AS i FROM series))"
    dense = f"(SELECT series_id, chunk_no, list_transform(range({1 << t.gram}), lambda g: len(list_filter(codes, lambda c: c = g))) AS weights, sig FROM ({_signed(tiny_chunks, 'series_id, chunk_no', t)}))"
    runs = "SELECT table_id, bucket, min(id) AS lo, max(id) AS hi FROM (SELECT table_id, bucket, id, id - row_number() OVER (PARTITION BY table_id, bucket ORDER BY id) AS g FROM (SELECT table_id, bucket, unnest(parts) AS id FROM gix)) GROUP BY table_id, bucket, g"
    ratio = "CASE WHEN e.dist = 0 AND a.dist = 0 THEN 1.0 WHEN e.dist > 0 THEN a.dist / e.dist END"
    return {
        "walk_by_supplier": using("SELECT * FROM walk", "walk"),
        "walk_by_nation": _walk("lineitem JOIN supplier ON l_suppkey = s_suppkey", "s_nationkey", "l_shipdate, l_orderkey, l_linenumber, l_suppkey, l_partkey, l_extendedprice", PRICE),
        "walk_by_event_type": _walk("events", "event_type", "ts, event_id", CENTS),
        "walk_by_user": _walk("events", "user_id", "ts, event_id", CENTS),
        "walk_by_customer_nation": _walk("orders JOIN customer ON o_custkey = c_custkey", "c_nationkey", "o_orderdate, o_orderkey", "CAST(floor(o_totalprice) AS BIGINT) - 250000"),
        "walk_blocks": using("SELECT * FROM walk", "walk"),
        "letters_by_doc": using("SELECT series_id, pos, CAST(sum(step) OVER (PARTITION BY series_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS BIGINT) AS x FROM letters", "letters").replace(" WHERE doc_id % 20 = 0", ""),
        "letters_cut": """WITH l AS (SELECT lang, doc_id, i, (instr('abcdefghijklmnopqrstuvwxyz', lower(text)[i]) % 5) - 2 AS step FROM (SELECT lang, doc_id, text, unnest(range(1, length(lower(text)) + 1)) AS i FROM documents)),
p AS (SELECT lang, row_number() OVER w - 1 AS pos, sum(step) OVER (w ROWS UNBOUNDED PRECEDING) AS x FROM l WINDOW w AS (PARTITION BY lang ORDER BY doc_id, i))
SELECT lang || '/' || (pos // 1000) AS series_id, count(*) AS n, CAST(arg_min(x, pos) AS BIGINT) AS first_x, CAST(arg_max(x, pos) AS BIGINT) AS last_x FROM p GROUP BY lang, pos // 1000 HAVING count(*) = 1000""",
        "vectors": "SELECT CAST(vec_id AS VARCHAR) AS series_id, len(embedding) AS n, CAST(list_sum(list_transform(embedding, lambda x: CAST(round(x::DOUBLE * 1000000) AS BIGINT))) AS BIGINT) AS total FROM embeddings",
        "layout_ids": using("SELECT * FROM lay", "lay"),
        "segments": using(f"SELECT part_id, slot, CAST(i AS INT) AS seg_no, len(vals[i * {W} + 1 : (i + 1) * {W}]) AS points, CAST(list_sum(vals[i * {W} + 1 : (i + 1) * {W}]) AS BIGINT) AS total FROM (SELECT l.part_id, l.slot, s.vals, unnest(range((s.n - 1) // {W} + 1)) AS i FROM series s JOIN lay l USING (series_id))", "lay"),
        "chunks_disjoint": using(f"SELECT series_id, chunk_no, vals[1] AS first_x, vals[{W}] AS last_x FROM chunks", "chunks"),
        "chunks_sliding": using(f'SELECT query_id, "offset", vals[1] AS first_x, vals[{W}] AS last_x FROM qwin', "qwin"),
        "chunks_enumerated_count": using(f"SELECT series_id, greatest(n - {W} + 1, 0) AS windows FROM series WHERE n >= {W}", "series"),
        "sketch_bits": using("SELECT series_id, chunk_no, array_to_string(bits, '') AS bits FROM signed", "signed"),
        "gram_weights": using("SELECT series_id, chunk_no, gram, weight FROM gramw", "gramw"),
        "gram_dense": using(f"SELECT series_id, chunk_no, array_to_string(weights, ',') AS weights FROM {dense}", "series"),
        "signature_fold": using(f"SELECT series_id, chunk_no, array_to_string(sig, ',') AS sig FROM {dense}", "series"),
        "signature_sparse": using("SELECT series_id, chunk_no, array_to_string(sig, ',') AS sig FROM signed", "signed"),
        "band_keys": using("SELECT * FROM keys", "keys"),
        "band_keys_arrow": using("SELECT * FROM keys", "keys"),
        "sparsity": using(f"SELECT round(avg(1 - len(list_distinct(codes)) / {1 << P.gram}.0::DOUBLE), 6) AS sparsity, count(*) AS windows FROM signed", "signed"),
        "weighted_jaccard": using(JACCARD, "gramw"),
        "collision_curve": using(f"SELECT similarity, pairs, bands, rows, round(1 - pow(1 - pow(similarity, rows), bands), 6) AS probability FROM (SELECT jaccard AS similarity, count(*) AS pairs FROM ({JACCARD}) GROUP BY jaccard), (VALUES {', '.join(map(str, CURVE))}) v(bands, rows)", "gramw"),
        "hamming_sketch": using("SELECT a.series_id, a.chunk_no, CAST(list_sum(list_transform(range(1, len(a.bits) + 1), lambda i: CASE WHEN a.bits[i] = b.bits[i] THEN 0 ELSE 1 END)) AS BIGINT) AS distance FROM signed a JOIN signed b ON a.series_id = b.series_id AND b.chunk_no = a.chunk_no + 1", "signed"),
        "signature_similarity": using(f"SELECT a.series_id, a.chunk_no, round(len(list_filter(range(1, {P.signature + 1}), lambda i: a.sig[i] = b.sig[i])) / {P.signature}.0::DOUBLE, 6) AS similarity FROM signed a JOIN signed b ON a.series_id = b.series_id AND b.chunk_no = a.chunk_no + 1", "signed"),
        "wmh_replicated": using("SELECT id, draw, min(md5(draw || ':' || gram || ':' || copy)) AS value FROM (SELECT id, gram, copy, unnest(range(8)) AS draw FROM (SELECT series_id || '/' || chunk_no AS id, gram, unnest(range(1, weight + 1)) AS copy FROM gramw)) GROUP BY id, draw", "gramw"),
        "local_index": using("SELECT * FROM local_ix", "local_ix"),
        "global_index": using("SELECT table_id, bucket, array_to_string(parts, ',') AS parts FROM gix", "gix"),
        "global_ranges": using(f"SELECT table_id, bucket, string_agg(lo || '-' || hi, ',' ORDER BY lo) AS ranges FROM ({runs}) GROUP BY table_id, bucket", "gix"),
        "global_bitmap": using("SELECT table_id, bucket, CAST(list_min(parts) // 32 AS INT) AS first, array_to_string(list_transform(range(list_min(parts) // 32, list_max(parts) // 32 + 1), lambda w: CAST(coalesce(list_sum(list_transform(list_filter(parts, lambda p: p // 32 = w), lambda p: CAST(1 AS BIGINT) << (p % 32))), 0) AS BIGINT)), ',') AS words FROM gix", "gix"),
        "global_choice": using(f"SELECT table_id, bucket, len(parts) AS n_parts, CASE WHEN 8 * runs <= 8 THEN 'range' ELSE 'bitmap' END AS encoding FROM gix JOIN (SELECT table_id, bucket, count(*) AS runs FROM ({runs}) GROUP BY table_id, bucket) USING (table_id, bucket)", "gix"),
        "global_decoded": using("SELECT table_id, bucket, unnest(parts) AS part_id FROM gix", "gix"),
        "global_merged": using("SELECT table_id, bucket, array_to_string(parts, ',') AS parts FROM gix", "gix"),
        "index_entries_by_table": using("SELECT table_id, count(*) AS entries, count(DISTINCT bucket) AS buckets FROM local_ix GROUP BY table_id", "local_ix"),
        "picked_queries": using("SELECT query_id, series_id, start, CAST(list_sum(q) AS BIGINT) AS total FROM queries", "queries"),
        "query_keys": using("SELECT * FROM qkeys", "qkeys", p=SELECTIVE),
        "pruned_parts": using("SELECT DISTINCT query_id, unnest(parts) AS part_id FROM qkeys JOIN gix USING (table_id, bucket)", "qkeys", "gix", p=SELECTIVE),
        "candidates": using("SELECT * FROM cand", "cand", p=SELECTIVE),
        "candidates_merge_join": using("SELECT * FROM cand", "cand", p=SELECTIVE),
        "candidates_min_hits": using("SELECT * FROM cand WHERE hits >= 2", "cand", p=SELECTIVE),
        "knn_approx": using("SELECT * FROM approx", "approx", p=SELECTIVE),
        "knn_segments": using("SELECT * FROM approx", "approx", p=SELECTIVE),
        "knn_batch": using("SELECT query_id, count(*) AS answers, min(dist) AS nearest, max(dist) AS farthest FROM approx GROUP BY query_id", "approx", p=SELECTIVE),
        "knn_filtered": using("SELECT * FROM (" + _top("(SELECT d.* FROM dist d JOIN supplier ON CAST(d.series_id AS BIGINT) = s_suppkey JOIN nation ON s_nationkey = n_nationkey WHERE n_regionkey IN (0, 1))") + ")", "dist", p=SELECTIVE),
        "knn_series": using(_top("(SELECT query_id, series_id, arg_min(start, (dist2, start)) AS start, min(dist2) AS dist2 FROM dist GROUP BY query_id, series_id)"), "dist", p=SELECTIVE),
        "exact_knn": using("SELECT * FROM exact", "exact"),
        "bounded_scan": using("SELECT * FROM exact", "exact"),
        "knn_by_doubling": using("SELECT * FROM exact", "exact"),
        "knn_scan_on_short": using("SELECT * FROM approx", "approx", p=SELECTIVE),
        "mean_index": using("SELECT * FROM mean_ix", "mean_ix"),
        "mean_probe": using("SELECT query_id, i, parts, series_id, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi FROM probed", "probed"),
        "mean_probe_range_join": using("SELECT query_id, i, parts, series_id, CAST(lo AS BIGINT) AS lo, CAST(hi AS BIGINT) AS hi FROM probed", "probed"),
        "interval_intersect": using("SELECT query_id, series_id, count(*) AS starts FROM (SELECT query_id, series_id, start FROM (SELECT query_id, series_id, i, parts, unnest(range(greatest(lo, 0), hi + 1)) AS start FROM probed) GROUP BY query_id, series_id, start, parts HAVING count(DISTINCT i) = parts) GROUP BY query_id, series_id", "probed"),
        "range_query": using(f"SELECT query_id, series_id, start, dist2 FROM alldist WHERE sqrt(CAST(dist2 AS DOUBLE)) <= {EPS}", "alldist"),
        "error_ratio": using(f"SELECT e.query_id, round(avg({ratio}), 6) AS error_ratio, count(a.dist) AS returned, count(*) FILTER (e.dist = 0 AND a.dist > 0) AS undefined_ranks FROM exact e LEFT JOIN approx a ON a.query_id = e.query_id AND a.rank = e.rank GROUP BY e.query_id", "exact", "approx", p=SELECTIVE),
        "recall": using("SELECT e.query_id, round(count(a.rank) / count(*)::DOUBLE, 6) AS recall FROM exact e LEFT JOIN approx a ON a.query_id = e.query_id AND a.series_id = e.series_id AND a.start = e.start GROUP BY e.query_id", "exact", "approx", p=SELECTIVE),
        "missed_neighbours": using("SELECT query_id, series_id, start, rank FROM exact e WHERE NOT EXISTS (SELECT 1 FROM approx a WHERE a.query_id = e.query_id AND a.series_id = e.series_id AND a.start = e.start)", "exact", "approx", p=SELECTIVE),
        "recall_intersect": using("SELECT query_id, series_id, start FROM exact INTERSECT SELECT query_id, series_id, start FROM approx", "exact", "approx", p=SELECTIVE),
        "except_missed": using("SELECT query_id, series_id, start FROM exact EXCEPT ALL SELECT query_id, series_id, start FROM approx", "exact", "approx", p=SELECTIVE),
        "selectivity": using(f"SELECT query_id, coalesce(c, 0) AS candidates, positions, round(coalesce(c, 0) / positions::DOUBLE, 6) AS fraction FROM (SELECT query_id, (SELECT CAST(sum(n - {Q_LEN} + 1) AS BIGINT) FROM series WHERE n >= {Q_LEN}) AS positions FROM queries) LEFT JOIN (SELECT query_id, count(*) AS c FROM cand GROUP BY query_id) USING (query_id)", "cand", "queries", p=SELECTIVE),
        "exact_prefix": using("SELECT * FROM exact", "exact"),
        "knn_abandon": using("SELECT * FROM approx", "approx", p=SELECTIVE),
        "knn_enumerated": using(_top("edist"), "edist", p=SELECTIVE),
        "knn_letters": using("SELECT * FROM approx", "approx", p=SELECTIVE, series=LETTER_SERIES, jitter=0),
        "knn_events": using("SELECT * FROM approx", "approx", p=SELECTIVE, series=EVENT_SERIES),
        "exact_events": using("SELECT * FROM exact", "exact", series=EVENT_SERIES),
        "recall_events": using("SELECT e.query_id, round(count(a.rank) / count(*)::DOUBLE, 6) AS recall FROM exact e LEFT JOIN approx a ON a.query_id = e.query_id AND a.series_id = e.series_id AND a.start = e.start GROUP BY e.query_id", "exact", "approx", p=SELECTIVE, series=EVENT_SERIES),
        "sketch_centred": using("SELECT series_id, chunk_no, array_to_string(bits, '') AS bits FROM signed", "signed", p=SELECTIVE),
        "signature_polynomial": using("SELECT series_id, chunk_no, array_to_string(sig, ',') AS sig FROM signed", "signed", p=SELECTIVE),
        "signature_udf": using("SELECT series_id, chunk_no, array_to_string(sig, ',') AS sig FROM signed", "signed"),
        "query_bits_shared": using("SELECT query_id, \"offset\", array_to_string(bits, '') AS bits FROM qsigned", "qsigned", p=SELECTIVE),
        "signature_double": using(f"SELECT series_id, chunk_no, array_to_string(list_transform(range({t.signature}), lambda b: round(fmod(fmod(fmod(fmod(1.62::DOUBLE * weights[2 * b + 1] + 4.69::DOUBLE, 101::DOUBLE), 11::DOUBLE) + 1.62::DOUBLE * weights[2 * b + 2] + 4.69::DOUBLE, 101::DOUBLE), 11::DOUBLE) * 1000000)::BIGINT), ',') AS sig FROM {dense}", "series"),
        "lossless_keys": using("SELECT table_id, count(*) AS entries, count(DISTINCT bucket) AS buckets FROM keys GROUP BY table_id", "keys", p=LOSSLESS),
        "window_bound": "SELECT CAST(l_suppkey AS VARCHAR) AS series_id, count(*) AS shortest, (count(*) + 1) // 2 AS window FROM lineitem GROUP BY l_suppkey",
        "fetched_segments": using(f"SELECT part_id, slot, 1 AS seg_no, CAST(list_sum(vals[{W} + 1 : {2 * W}]) AS BIGINT) AS total FROM series JOIN lay USING (series_id) WHERE series.n > {W}", "lay"),
        "index_size": using(f"SELECT (SELECT count(*) FROM local_ix) AS entries, (SELECT count(*) FROM gix) AS keys, (SELECT count(DISTINCT (part_id, table_id, bucket)) FROM local_ix) AS part_keys, (SELECT CAST(sum(n) AS BIGINT) FROM series) AS points", "gix", p=SELECTIVE),
        "parts_read": using("SELECT query_id, count(*) AS parts, round(count(*) / (SELECT count(DISTINCT CAST(series_id AS BIGINT) % 16) FROM series)::DOUBLE, 6) AS share FROM (SELECT DISTINCT query_id, CAST(series_id AS BIGINT) % 16 AS part FROM qkeys JOIN keys USING (table_id, bucket)) GROUP BY query_id", "qkeys", "keys", p=SELECTIVE),
        "build_windows": using("SELECT 0 AS index_id, table_id, count(*) AS entries FROM keys GROUP BY table_id", "keys", p=SELECTIVE) + " UNION ALL " + "SELECT 1, table_id, entries FROM (" + using("SELECT table_id, count(*) AS entries FROM keys GROUP BY table_id", "keys") + ")",
        "lateral_starts": using(f"SELECT series_id, unnest(range(n - {Q_LEN} + 1)) AS start FROM series WHERE n >= {Q_LEN}", "series"),
        "longest_props": "SELECT CAST(event_type AS VARCHAR) AS event_type, max(props) AS last_props, min(props) AS first_props, count(*) AS n FROM events GROUP BY 1",
        "topk_udaf": using("SELECT query_id, array_to_string(list_transform(list(dist2 ORDER BY dist2)[1:5], lambda d: CAST(d AS VARCHAR)), ',') AS best FROM dist GROUP BY query_id", "dist", p=SELECTIVE),
        "quantiles": using("SELECT series_id, quantile_disc(x, 0.25) AS q1, quantile_disc(x, 0.5) AS q2, quantile_disc(x, 0.75) AS q3 FROM walk GROUP BY series_id", "walk"),
        "gram_text": using(f"SELECT gram, lpad(bin(gram), {P.gram}, '0') AS text, gram AS back, CAST(sum(weight) AS BIGINT) AS weight FROM gramw GROUP BY gram", "gramw"),
        "hot_buckets": using("SELECT table_id, bucket, count(*) AS entries FROM keys GROUP BY table_id, bucket HAVING count(*) > 0.05 * (SELECT count(*) FROM chunks)", "keys"),
        "replicated": using("SELECT series_id || '#' || c AS series_id, pos, x + CASE WHEN c > 0 THEN ((pos * 7919 + c * 104729) % 101 - 50) * 5 ELSE 0 END AS x FROM walk, range(2) t(c)", "walk"),
        "long_series": using("SELECT series_id, n FROM series WHERE n >= 600", "series"),
        "break_even": f"SELECT series_id, idx, scan, search, round((idx - (scan - search)) / scan, 9) AS printed, round(CASE WHEN scan > search THEN idx / (scan - search) END, 9) AS natural FROM (SELECT CAST(l_suppkey AS VARCHAR) AS series_id, CAST(count(*) AS DOUBLE) AS idx, CAST(count(*) - {Q_LEN} + 1 AS DOUBLE) AS scan, CAST(count(*) // {W} AS DOUBLE) AS search FROM lineitem GROUP BY l_suppkey HAVING count(*) >= {Q_LEN})",
        "value_distribution": using("SELECT CASE WHEN x < -3000000 THEN 0 WHEN x >= 3000000 THEN 13 ELSE CAST(floor((x + 3000000) / 500000.0::DOUBLE) AS BIGINT) + 1 END AS bucket, count(*) AS n, min(x) AS lo, max(x) AS hi FROM walk GROUP BY 1", "walk"),
        "bucket_load": using("SELECT table_id, count(DISTINCT bucket) AS buckets, count(*) AS entries, count(DISTINCT series_id) AS series FROM local_ix GROUP BY table_id", "local_ix"),
        "bucket_rollup": using("SELECT table_id, part_id, count(*) AS entries, count(DISTINCT bucket) AS buckets, CAST(grouping(table_id, part_id) AS BIGINT) AS level FROM local_ix GROUP BY ROLLUP (table_id, part_id)", "local_ix"),
        "load_cube": "SELECT r_name AS region, n_name AS nation, count(*) AS readings FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY CUBE (r_name, n_name)",
        "load_grouping_sets": using("SELECT table_id, part_id, count(*) AS entries FROM local_ix GROUP BY GROUPING SETS ((table_id), (part_id), ())", "local_ix"),
        "rank_functions": using("SELECT query_id, rank, CAST(rank() OVER o AS INT) AS r, CAST(dense_rank() OVER o AS INT) AS dr, CAST(ntile(4) OVER t AS INT) AS tile, round(percent_rank() OVER o, 6) AS pr, round(cume_dist() OVER o, 6) AS cd FROM exact WINDOW o AS (PARTITION BY query_id ORDER BY dist), t AS (PARTITION BY query_id ORDER BY rank)", "exact"),
        "lag_steps": using("SELECT series_id, pos, x - coalesce(lag(x) OVER o, 0) AS step, lead(x) OVER o AS after, first_value(x) OVER a AS first_x, last_value(x) OVER a AS last_x, nth_value(x, 3) OVER a AS third_x FROM walk WINDOW o AS (PARTITION BY series_id ORDER BY pos), a AS (PARTITION BY series_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", "walk"),
        "moving_mean": using(f"SELECT series_id, start AS pos, round(total / {W}.0::DOUBLE, 6) AS mean FROM totals", "totals"),
        "range_frame": using("SELECT event_id, count(*) OVER w AS n, CAST(sum(cents) OVER w AS BIGINT) AS cents FROM ev WINDOW w AS (PARTITION BY event_type ORDER BY us RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW)", "ev"),
        "asof_grid": "SELECT g.event_type, epoch_us(g.ts) AS slot, (SELECT arg_max(round(e.value, 2), (e.ts, e.event_id)) FROM events e WHERE e.event_type = g.event_type AND e.ts <= g.ts) AS value FROM (SELECT event_type, unnest(generate_series(date_trunc('hour', min(ts)), date_trunc('hour', max(ts)), INTERVAL 1 HOUR)) AS ts FROM events GROUP BY event_type) g",
        "all_pairs_ed": "SELECT CAST(a.vec_id AS VARCHAR) AS query_id, CAST(b.vec_id AS VARCHAR) AS series_id, round(sqrt(CAST(list_sum(list_transform(range(1, 65), lambda i: (CAST(round(a.embedding[i]::DOUBLE * 1000000) AS BIGINT) - CAST(round(b.embedding[i]::DOUBLE * 1000000) AS BIGINT)) * (CAST(round(a.embedding[i]::DOUBLE * 1000000) AS BIGINT) - CAST(round(b.embedding[i]::DOUBLE * 1000000) AS BIGINT)))) AS DOUBLE)), 6) AS dist FROM (SELECT * FROM embeddings WHERE vec_id % 100 = 0) a, embeddings b",
        "knn_vote": """WITH v AS (SELECT vec_id, label, list_transform(embedding, lambda x: CAST(round(x::DOUBLE * 1000000) AS BIGINT)) AS e FROM embeddings),
d AS (SELECT a.vec_id AS q, b.vec_id AS s, b.label, CAST(list_sum(list_transform(range(1, 65), lambda i: (a.e[i] - b.e[i]) * (a.e[i] - b.e[i]))) AS BIGINT) AS d2 FROM (SELECT * FROM v WHERE vec_id % 100 = 0) a JOIN v b ON a.vec_id <> b.vec_id),
r AS (SELECT *, row_number() OVER (PARTITION BY q ORDER BY d2, s) AS rank FROM d), c AS (SELECT q, label, count(*) AS votes FROM r WHERE rank <= 15 GROUP BY q, label)
SELECT CAST(q AS VARCHAR) AS query_id, label, votes FROM (SELECT *, row_number() OVER (PARTITION BY q ORDER BY votes DESC, label) AS place FROM c) WHERE place = 1""",
        "planted_passages": "SELECT b.item_id, d.doc_id, CAST(instr(lower(d.text), lower(b.text)) - 1 AS BIGINT) AS start FROM benchmark b JOIN documents d ON contains(d.text, b.text)",
        "prune_semi": using("SELECT * FROM cand WHERE CAST(series_id AS BIGINT) % 4 IN (0, 1)", "cand", p=SELECTIVE),
        "unhit_series": using("SELECT series_id FROM series WHERE series_id NOT IN (SELECT series_id FROM cand WHERE hits >= 2)", "cand", p=SELECTIVE),
        "json_k": "SELECT CAST(json_extract_string(props, '$.k') AS INT) AS k, count(*) AS n, max(CAST(json_extract_string(props, '$.k') AS INT)) AS k_again FROM events GROUP BY 1",
        "pivot_eval": using("SELECT e.query_id, " + ", ".join(f"round(count(*) FILTER (e.rank <= {k} AND EXISTS (SELECT 1 FROM approx a WHERE a.query_id = e.query_id AND a.series_id = e.series_id AND a.start = e.start AND a.rank <= {k})) / {k}.0::DOUBLE, 6) AS k{k}" for k in (1, 5, 10)) + " FROM exact e GROUP BY e.query_id", "exact", "approx", p=SELECTIVE),
        "stream_tumbling": using("SELECT event_type, us - us % 86400000000 AS start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ev GROUP BY 1, 2", "ev"),
        "stream_sliding": using("SELECT event_type, us - us % 86400000000 - d * 86400000000 AS start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM ev, range(2) t(d) GROUP BY 1, 2", "ev"),
        "stream_session": using("SELECT user_id, min(us) AS start, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY us, event_id) AS s FROM (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us, event_id) <= 21600000000 THEN 0 ELSE 1 END AS new FROM ev)) GROUP BY user_id, s", "ev"),
    }
