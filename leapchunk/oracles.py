"""DuckDB's SQL for the same relations, written apart from the Spark code."""

from __future__ import annotations

#: documents as files.
FILES = "f AS (SELECT doc_id AS file_id, 'all' AS lineage, CAST(doc_id // 100 AS INT) AS generation, encode(coalesce(text, '')) AS c, octet_length(encode(coalesce(text, ''))) AS n FROM documents)"

#: documents in fixed chunks of 256 bytes.
FIXED = FILES + """,
ch AS (SELECT file_id, lineage, generation, CAST(i AS INT) AS seq, CAST(i * 256 AS BIGINT) AS "offset", CAST(least(256, n - i * 256) AS INT) AS length, sha1(c[i * 256 + 1 : i * 256 + 256]) AS fp
       FROM f, unnest(range(0, (n + 255) // 256)) AS u(i))"""

#: transcripts (all turns so far), a file each.
TRANSCRIPTS = """tf AS (SELECT conv_id, turn, encode(string_agg(text || chr(10), '') OVER (PARTITION BY conv_id ORDER BY turn)) AS c FROM conversations),
f AS (SELECT conv_id * 100 + turn AS file_id, CAST(conv_id AS VARCHAR) AS lineage, CAST(turn AS INT) AS generation, c, octet_length(c) AS n FROM tf)"""

_MARKED = """ch AS (SELECT k.*, lineage, generation, CAST('0x' || hex(c["offset" + length : "offset" + length]) AS INT) AS last_byte FROM chunks k JOIN f ON f.file_id = k.file_id),
fl AS (SELECT *, row_number() OVER (PARTITION BY fp ORDER BY generation, lineage, file_id, seq) > 1 AS is_dup FROM ch),
lq AS (SELECT *, is_dup AND coalesce(lag(is_dup) OVER w, false) AS in_lq, is_dup AND NOT coalesce(lag(is_dup) OVER w, false) AS is_head FROM fl WINDOW w AS (PARTITION BY file_id ORDER BY seq)),
lr AS (SELECT *, CASE WHEN is_dup THEN sum(is_head::INT) OVER (PARTITION BY file_id ORDER BY seq) END AS run_id FROM lq)"""

_BYTES = """
hx AS (SELECT file_id, n, regexp_extract_all(hex(c), '..') AS xs FROM f),
b AS (SELECT file_id, n, generate_subscripts(xs, 1) AS i, unnest(xs) AS x FROM hx)"""
_W = "OVER (PARTITION BY file_id ORDER BY i)"


def _gear_stages() -> str:
    out = ["h0 AS (SELECT file_id, n, i, v AS h FROM b JOIN gear USING (x))"]
    for k, m in enumerate((1, 2, 4, 8, 16)):
        out.append(f"h{k + 1} AS (SELECT file_id, n, i, (h + (coalesce(lag(h, {m}) {_W}, 0) << {m})) & 4294967295 AS h FROM h{k})")
    return ",\n".join(out)


def _rabin_stages() -> str:
    out = ["h0 AS (SELECT file_id, n, i, v AS h FROM b JOIN gear USING (x))"]
    for k, m in enumerate((1, 2, 4, 8, 16)):
        keep = ", h AS q" if m == 16 else ""
        out.append(f"h{k + 1} AS (SELECT file_id, n, i{keep}, xor(h, {_nest(f'coalesce(lag(h, {m}) {_W}, 0)', 8 * m)}) AS h FROM h{k})")
    out.append(f"h6 AS (SELECT file_id, n, i, xor(h, {_nest(f'coalesce(lag(q, 32) {_W}, 0)', 256)}) AS h FROM h5)")
    return ",\n".join(out)


def _nest(v: str, s: int) -> str:
    """The product as nested one-element list transforms, so that each step's value is computed once."""
    steps = []
    while s:
        steps.append(min(s, 28))
        s -= steps[-1]
    out = f"[{v}]"
    for step in steps:
        t = f"(z << {step})"
        out = f"list_transform({out}, lambda z: xor(xor({t} & 2147483647, {t} >> 31), ({t} >> 31) << 3))"
    return f"{out}[1]"


def cdc(hash: str, least: int = 128, most: int = 384, bits: int = 7, files: str = FILES) -> str:
    """CTEs up to ``chunks`` (file_id, seq, offset, length, cut, fp) of all files f, by default documents; ``fn`` holds their candidates."""
    if hash == "gear":
        value, stages, last, test, window = "CAST('0x' || sha256('gear:' || k)[1:8] AS BIGINT)", _gear_stages(), "h5", f"h >> {32 - bits} = 0", 32
    else:
        value, stages, last, test, window = "CAST(k AS BIGINT)", _rabin_stages(), "h6", f"h >> {31 - bits} = 1", 48
    return f"""
RECURSIVE {files},{_BYTES},
gear AS (SELECT printf('%02X', k) AS x, {value} AS v FROM unnest(range(0, 256)) AS u(k)),
{stages},
cand AS MATERIALIZED (SELECT file_id, list(i ORDER BY i) AS att FROM {last} WHERE {test} AND i >= {window} GROUP BY file_id),
fn AS MATERIALIZED (SELECT file_id, n, coalesce(att, []) AS att FROM f LEFT JOIN cand USING (file_id) WHERE n > 0),
step AS (
  SELECT file_id, CAST(0 AS INT) AS seq, CAST(0 AS BIGINT) AS s, coalesce(list_filter(att, lambda x: x >= {least} AND x <= least(n, {most}) AND n > {least})[1], CASE WHEN n <= {least} THEN n ELSE least(n, {most}) END) AS e,
         len(list_filter(att, lambda x: x >= {least} AND x <= least(n, {most}) AND n > {least})) > 0 AS hit, n FROM fn
  UNION ALL
  SELECT p.file_id, p.seq + 1, p.e, coalesce(list_filter(att, lambda x: x >= p.e + {least} AND x <= least(p.n, p.e + {most}) AND p.n - p.e > {least})[1], CASE WHEN p.n - p.e <= {least} THEN p.n ELSE least(p.n, p.e + {most}) END),
         len(list_filter(att, lambda x: x >= p.e + {least} AND x <= least(p.n, p.e + {most}) AND p.n - p.e > {least})) > 0, p.n
  FROM step p JOIN fn ON fn.file_id = p.file_id WHERE p.e < p.n),
chunks AS (SELECT step.file_id, seq, s AS "offset", CAST(e - s AS INT) AS length, CASE WHEN hit THEN 'hash' WHEN e - s = {most} THEN 'max' ELSE 'eof' END AS cut, sha1(c[s + 1 : e]) AS fp FROM step JOIN f ON f.file_id = step.file_id)"""


#: transcripts in regular chunks (Gear), with their duplicates and runs.
TURNS = f"{cdc('gear', files=TRANSCRIPTS)},\n{_MARKED}"

#: documents in regular chunks (Gear).
CHUNKED = f"{cdc('gear')},\nch AS (SELECT k.*, lineage, generation FROM chunks k JOIN f ON f.file_id = k.file_id)"


def static_leap(accept: str) -> str:
    """Leap chunking of the later transcripts against the hints of the fifth ones, step by step."""
    window = "(list_contains(fn.att, p.e + x.size) OR x.size = 384 OR p.e + x.size = p.n)"
    test = {
        "FF": "true",
        "MT": "hex(f.c[p.e + x.size : p.e + x.size]) = printf('%02X', x.last)",
        "RWT": window,
        "FPT": f"{window} AND list_contains(pl.fps, sha1(f.c[p.e + 1 : p.e + x.size]))",
    }[accept]
    roll = "coalesce(list_filter(fn.att, lambda z: z >= p.e + 128 AND z <= least(p.n, p.e + 384) AND p.n - p.e > 128)[1], CASE WHEN p.n - p.e <= 128 THEN p.n ELSE least(p.n, p.e + 384) END)"
    return f"""WITH {cdc("rabin", files=TRANSCRIPTS)},
old AS (SELECT k.*, lineage, CAST('0x' || hex(c["offset" + length : "offset" + length]) AS INT) AS last_byte FROM chunks k JOIN f ON f.file_id = k.file_id WHERE generation = 4),
nx AS (SELECT lineage, fp, seq, lead(length) OVER w AS size, lead(last_byte) OVER w AS last FROM old WINDOW w AS (PARTITION BY file_id ORDER BY seq)),
la AS (SELECT lineage, fp, size, max(seq) AS att, arg_max(last, seq) AS last FROM nx WHERE size >= 128 GROUP BY ALL),
hi AS MATERIALIZED (SELECT lineage, fp, list({{'size': size, 'last': last}} ORDER BY att DESC)[1:2] AS hints FROM la GROUP BY ALL),
pl AS MATERIALIZED (SELECT lineage, list(DISTINCT fp) AS fps FROM old GROUP BY 1),
nf AS MATERIALIZED (SELECT f.*, coalesce(fps, []) AS fps FROM f LEFT JOIN pl USING (lineage) WHERE generation > 4 AND n > 0),
leap AS (
  SELECT file_id, -1 AS seq, CAST(0 AS BIGINT) AS s, CAST(0 AS BIGINT) AS e, n, '' AS fp, false AS known, 'roll' AS mode, -1 AS slot FROM nf
  UNION ALL
  SELECT q.file_id, q.seq, q.s, q.e2, q.n, sha1(nf.c[q.s + 1 : q.e2]), list_contains(nf.fps, sha1(nf.c[q.s + 1 : q.e2])), CASE WHEN q.j IS NULL THEN 'roll' ELSE 'leap' END, coalesce(q.j - 1, -1)
  FROM (SELECT p.file_id, p.seq + 1 AS seq, p.e AS s, p.n, CAST(a.j AS INT) AS j, CASE WHEN a.j IS NULL THEN {roll} ELSE p.e + a.hints[a.j].size END AS e2
        FROM (SELECT p.file_id, h.hints, list_filter(range(1, coalesce(len(h.hints), 0) + 1), lambda j: list_filter([h.hints[j]], lambda x: p.e + x.size <= p.n AND {test})[1] IS NOT NULL)[1] AS j
              FROM leap p JOIN nf f ON f.file_id = p.file_id JOIN fn ON fn.file_id = p.file_id LEFT JOIN pl ON pl.lineage = f.lineage LEFT JOIN hi h ON p.known AND h.lineage = f.lineage AND h.fp = p.fp WHERE p.e < p.n) a
        JOIN leap p ON p.file_id = a.file_id JOIN fn ON fn.file_id = p.file_id) q
  JOIN nf ON nf.file_id = q.file_id)
SELECT nf.lineage, nf.generation, CAST(seq AS INT) AS seq, s AS "offset", CAST(e - s AS INT) AS length, leap.fp, mode, CAST(slot AS INT) AS slot FROM leap JOIN nf USING (file_id) WHERE seq >= 0"""


#: Boundaries and chunks of the later transcripts: a by static leaps without a test, b regular.
LIKENESS = f"""sa AS ({static_leap("FF")}),
sb AS (WITH {cdc("rabin", files=TRANSCRIPTS)} SELECT k.*, generation FROM chunks k JOIN f ON f.file_id = k.file_id WHERE generation > 4),
a AS (SELECT CAST(lineage AS BIGINT) * 100 + generation AS file_id, "offset" + length AS e, length, fp FROM sa),
b AS (SELECT file_id, "offset" + length AS e, length, fp FROM sb)"""

#: documents by source, ten releases.
RELEASES = """m AS (SELECT max(doc_id) + 1 AS nn FROM documents),
rd AS (SELECT source, doc_id, text, r FROM documents, m, unnest(range(1, 11)) AS u(r) WHERE r >= doc_id * 10 // nn + 1),
ra AS (SELECT source AS lineage, CAST(r AS INT) AS generation, encode(string_agg(text, chr(10) ORDER BY doc_id)) AS c FROM rd GROUP BY 1, 2),
f AS (SELECT row_number() OVER (ORDER BY lineage, generation) AS file_id, lineage, generation, c, octet_length(c) AS n FROM ra)"""

CHUNK_LIST = 'file_id, seq, "offset", length, fp, cut'
RESTORED = f"WITH {FILES} SELECT file_id, n AS n_bytes, n AS total, md5(c) AS content_md5 FROM f"

ORACLES = {
    "fsc_chunks": f'WITH {FIXED} SELECT file_id, seq, "offset", length, fp FROM ch',
    "fsc_ratio": f"WITH {FIXED}, u AS (SELECT fp, max(length) AS l, sum(length) AS t, count(*) AS n FROM ch GROUP BY fp) SELECT CAST(sum(t) AS BIGINT) AS input_bytes, CAST(sum(l) AS BIGINT) AS stored_bytes, CAST(sum(n) AS BIGINT) AS chunks, count(*) AS unique_chunks, sum(t) / sum(l) AS ratio FROM u",
    "cdc_gear_chunks": f"WITH {cdc('gear')} SELECT {CHUNK_LIST} FROM chunks",
    "cdc_sql_chunks": f"WITH {cdc('gear')} SELECT {CHUNK_LIST} FROM chunks",
    "leap_shared_fpt_chunks": f"WITH {cdc('rabin')} SELECT {CHUNK_LIST.replace(', cut', '')} FROM chunks",
    **{f"leap_static_{m.lower()}": static_leap(m) for m in ("FF", "RWT", "MT", "FPT")},
    "cdc_rabin_chunks": f"WITH {cdc('rabin')} SELECT {CHUNK_LIST} FROM chunks",
    "segmented_cdc_chunks": f"WITH {cdc('gear')} SELECT {CHUNK_LIST} FROM chunks",
    "leap_fpt_chunks": f"WITH {cdc('rabin')} SELECT {CHUNK_LIST.replace(', cut', '')} FROM chunks",
    "ideal_chunks": f"WITH {cdc('rabin')} SELECT {CHUNK_LIST} FROM chunks",
    "cdc_chunk_sizes": f"WITH {cdc('rabin')} SELECT CAST(length // 32 AS INT) AS bucket, count(*) AS chunks, CAST(sum(length) AS BIGINT) AS bytes FROM chunks GROUP BY 1",
    "cdc_ratio_by_source": f"WITH {cdc('rabin')}, u AS (SELECT source, fp, max(length) AS l, sum(length) AS t FROM chunks JOIN documents ON doc_id = file_id GROUP BY source, fp) SELECT source, CAST(sum(t) AS BIGINT) AS input_bytes, CAST(sum(l) AS BIGINT) AS stored_bytes, sum(t) / sum(l) AS ratio FROM u GROUP BY source",
    "cdc_scanned_fraction": f"WITH {cdc('rabin')} SELECT sum(greatest(0, length - 128)) / sum(length) AS scanned FROM chunks",
    **{f"worst_case_chunks_{m}": f"WITH {cdc('rabin')} SELECT {CHUNK_LIST.replace(', cut', '')} FROM chunks" for m in ("rwt", "mt", "fpt")},
    **{f"leap_{m}_{e}": RESTORED for m in ("ff", "rwt", "mt") for e in ("lineage", "snapshot", "shared")},
    "mark_duplicates": f"WITH {TURNS} SELECT file_id, seq, fp, last_byte, is_dup FROM fl",
    "pool_refs": f"WITH {TURNS} SELECT fp, max(length) AS length, count(*) AS refs, arg_min(file_id, (generation, lineage, file_id, seq)) AS first_file, arg_min(seq, (generation, lineage, file_id, seq)) AS first_seq FROM ch GROUP BY fp",
    "recipes": f"WITH {FIXED} SELECT file_id, seq, fp, length AS size FROM ch",
    "restore_digest": f"WITH {FILES} SELECT file_id, n AS n_bytes, md5(c) AS content_md5 FROM f WHERE n > 0",
    **{
        f"learn_hints_k{k}": f"WITH {TURNS}, s AS (SELECT fp, lead(length) OVER w AS size, lead(last_byte) OVER w AS last, generation, file_id, seq FROM ch WINDOW w AS (PARTITION BY file_id ORDER BY seq)), r AS (SELECT fp, size, max((generation, file_id, seq)) AS att, arg_max(last, (generation, file_id, seq)) AS last FROM s WHERE size IS NOT NULL GROUP BY fp, size) SELECT fp, array_to_string((list(size || ':' || last ORDER BY att DESC))[1:{k}], ',') AS hints FROM r GROUP BY fp"
        for k in (1, 2)
    },
    "hints_from_recipes": f"WITH {TURNS}, s AS (SELECT fp, lead(length) OVER (PARTITION BY file_id ORDER BY seq) AS z, file_id, seq FROM ch) SELECT fp, arg_min(z, (file_id, seq)) AS hint FROM s WHERE z IS NOT NULL GROUP BY fp",
    "hint_space": f"WITH {TURNS}, s AS (SELECT fp, lead(length) OVER (PARTITION BY file_id ORDER BY seq) AS size FROM ch), h AS (SELECT fp, least(2, count(DISTINCT size)) AS k FROM s WHERE size IS NOT NULL GROUP BY fp) SELECT (SELECT count(DISTINCT fp) FROM ch) AS fingerprints, CAST(sum(k) AS BIGINT) AS hints, CAST(sum(k) * 2 AS BIGINT) AS hint_bytes, (SELECT count(DISTINCT fp) * 20 FROM ch) AS digest_bytes, sum(k) * 2 / (SELECT count(DISTINCT fp) * 20 FROM ch) AS overhead FROM h",
    "lq_profile": f"WITH {TURNS}, p AS (SELECT lineage, generation, file_id, count(*) AS n, sum(is_dup::INT) AS d, sum(in_lq::INT) AS m FROM lr GROUP BY ALL) SELECT file_id, CAST(sum(n) OVER w AS BIGINT) AS chunks, 100.0::DOUBLE * sum(d) OVER w / sum(n) OVER w AS upper, 100.0::DOUBLE * sum(m) OVER w / sum(n) OVER w AS lower FROM p WINDOW w AS (PARTITION BY lineage ORDER BY generation, file_id)",
    "lq_profile_incl_head": f"WITH {TURNS}, p AS (SELECT lineage, generation, file_id, count(*) AS n, sum(is_dup::INT) AS d, sum(in_lq::INT) AS m, count(DISTINCT CASE WHEN in_lq THEN run_id END) AS h FROM lr GROUP BY ALL) SELECT file_id, 100.0::DOUBLE * (sum(m) OVER w + sum(h) OVER w) / sum(n) OVER w AS lower_incl_head, 100.0::DOUBLE * (sum(d) OVER w - sum(m) OVER w) / sum(n) OVER w AS isolated FROM p WINDOW w AS (PARTITION BY lineage ORDER BY generation, file_id)",
    "lq_cdf": f"WITH {TURNS}, r AS (SELECT lineage, count(*) - 1 AS l FROM lr WHERE is_dup GROUP BY lineage, file_id, run_id HAVING count(*) > 1) SELECT lineage, CAST(t AS INT) AS threshold, sum(CASE WHEN l < t THEN l ELSE 0 END) / sum(l) AS share FROM r, unnest([1,2,4,8,16,32,64,128,256,512]) AS u(t) GROUP BY 1, 2",
    "version_delta": f"WITH {TURNS}, d AS (SELECT DISTINCT lineage, generation, fp FROM ch) SELECT a.lineage, a.generation, count(b.fp) AS kept, count(*) - count(b.fp) AS added FROM d a LEFT JOIN d b ON a.lineage = b.lineage AND a.fp = b.fp AND b.generation = a.generation - 1 GROUP BY 1, 2",
    **{f"version_{n}": f"WITH {TURNS} SELECT lineage, fp FROM ch WHERE generation = 3 {op} SELECT lineage, fp FROM ch WHERE generation = 2" for n, op in (("union", "UNION"), ("union_all", "UNION ALL"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL"))},
    "new_chunks_anti": f"WITH {TURNS} SELECT file_id, seq, fp FROM ch WHERE generation > 0 AND fp NOT IN (SELECT fp FROM ch WHERE generation = 0)",
    "dup_chunks_semi": f"WITH {TURNS} SELECT file_id, seq, fp FROM ch WHERE generation > 0 AND fp IN (SELECT fp FROM ch WHERE generation = 0)",
    **{f"pool_lookup_{h}": f"WITH {TURNS} SELECT file_id, seq, count(*) OVER (PARTITION BY fp) AS refs FROM ch" for h in ("shuffle_hash", "merge", "broadcast")},
    "file_similarity": f"WITH {TURNS}, d AS (SELECT DISTINCT file_id, fp FROM ch), n AS (SELECT file_id, count(*) AS n FROM ch GROUP BY 1), p AS (SELECT x.file_id AS a, y.file_id AS b, count(*) AS shared FROM d x JOIN d y ON x.fp = y.fp AND x.file_id < y.file_id GROUP BY 1, 2) SELECT a, b, shared FROM p JOIN n na ON na.file_id = a JOIN n nb ON nb.file_id = b WHERE shared > 2 AND na.n <> nb.n",
    "edits_in_chunks": f'WITH {FIXED}, e AS (SELECT file_id, k * 100 AS pos FROM f, unnest(range(0, n // 100 + 1)) AS u(k) WHERE k * 100 < n) SELECT e.file_id, pos, seq FROM e JOIN ch ON ch.file_id = e.file_id AND pos >= "offset" AND pos < "offset" + length',
    "nearest_boundary": f"""WITH {LIKENESS} SELECT a.file_id, a.e AS "end", b.e AS nearest FROM a ASOF LEFT JOIN b ON a.file_id = b.file_id AND a.e >= b.e""",
    "boundary_likeness": f"""WITH {LIKENESS}, j AS (SELECT a.e IS NOT NULL AS x, b.e IS NOT NULL AS y FROM a FULL OUTER JOIN b ON a.file_id = b.file_id AND a.e = b.e) SELECT count(*) FILTER (x AND y) AS "both", count(*) FILTER (x AND NOT y) AS only_a, count(*) FILTER (y AND NOT x) AS only_b, count(*) FILTER (x AND y) / count(*)::DOUBLE AS jaccard FROM j""",
    "chunk_set_likeness": f"""WITH {LIKENESS}, ua AS (SELECT fp, max(length) AS l, sum(length) AS t FROM a GROUP BY 1), ub AS (SELECT fp, max(length) AS l, sum(length) AS t FROM b GROUP BY 1), j AS (SELECT count(*) FILTER (ua.fp IS NOT NULL AND ub.fp IS NOT NULL) / count(*)::DOUBLE AS jaccard FROM ua FULL OUTER JOIN ub ON ua.fp = ub.fp),
      r AS (SELECT (SELECT sum(t) / sum(l) FROM ua) AS ratio_a, (SELECT sum(t) / sum(l) FROM ub) AS ratio_b) SELECT jaccard, ratio_a, ratio_b, ratio_a / ratio_b AS ratio_kept FROM j, r""",
    "ratio_cube": f"WITH {CHUNKED}, s AS (SELECT ch.*, d.source, d.lang, CASE WHEN row_number() OVER (PARTITION BY fp ORDER BY generation, ch.lineage, file_id, seq) = 1 THEN length ELSE 0 END AS st FROM ch JOIN documents d ON d.doc_id = file_id) SELECT source, lang, CAST(sum(length) AS BIGINT) AS input_bytes, CAST(sum(st) AS BIGINT) AS stored_bytes, grouping(source, lang) AS level FROM s GROUP BY CUBE (source, lang)",
    "ratio_rollup": f"WITH {CHUNKED}, s AS (SELECT ch.*, d.source, d.lang, CASE WHEN row_number() OVER (PARTITION BY fp ORDER BY generation, ch.lineage, file_id, seq) = 1 THEN length ELSE 0 END AS st FROM ch JOIN documents d ON d.doc_id = file_id) SELECT source, lang, CAST(sum(length) AS BIGINT) AS input_bytes, CAST(sum(st) AS BIGINT) AS stored_bytes, grouping(source, lang) AS level FROM s GROUP BY ROLLUP (source, lang)",
    "ratio_by_label": f"WITH {CHUNKED}, u AS (SELECT quality, toxic, fp, max(length) AS l, sum(length) AS t FROM ch LEFT JOIN labels ON doc_id = file_id GROUP BY ALL) SELECT quality, toxic, CAST(sum(t) AS BIGINT) AS input_bytes, CAST(sum(l) AS BIGINT) AS stored_bytes, sum(t) / sum(l) AS ratio FROM u GROUP BY 1, 2",
    "top_chunks": f"WITH {TURNS} SELECT fp, count(*) AS refs, max(length) AS length FROM ch GROUP BY fp ORDER BY refs DESC, fp LIMIT 10",
    "running_unique_bytes": f"WITH {TURNS}, p AS (SELECT lineage, generation, file_id, sum(length) AS b, sum(CASE WHEN is_dup THEN 0 ELSE length END) AS u FROM fl GROUP BY ALL) SELECT file_id, CAST(b AS BIGINT) AS bytes, CAST(u AS BIGINT) AS unique_bytes, CAST(sum(b) OVER w AS BIGINT) AS running_bytes, CAST(sum(u) OVER w AS BIGINT) AS running_unique FROM p WINDOW w AS (PARTITION BY lineage ORDER BY generation, file_id)",
    "nearby_bytes": f'WITH {CHUNKED} SELECT file_id, seq, CAST(sum(length) OVER (PARTITION BY file_id ORDER BY "offset" RANGE BETWEEN 1024 PRECEDING AND CURRENT ROW) AS BIGINT) AS nearby FROM ch',
    "rank_chunks": f"WITH {TURNS}, d AS (SELECT file_id, fp, count(*) AS refs FROM ch GROUP BY 1, 2) SELECT file_id, fp, refs, CAST(row_number() OVER w AS INT) AS place, CAST(rank() OVER r AS INT) AS rank, CAST(dense_rank() OVER r AS INT) AS dense, CAST(ntile(4) OVER w AS INT) AS quarter, percent_rank() OVER r AS percent, cume_dist() OVER r AS cume FROM d WINDOW w AS (PARTITION BY file_id ORDER BY refs DESC, fp), r AS (PARTITION BY file_id ORDER BY refs DESC)",
    "size_percentiles": f"WITH {CHUNKED} SELECT quantile_cont(length, 0.1) AS p10, quantile_cont(length, 0.5) AS p50, quantile_cont(length, 0.9) AS p90, count(DISTINCT length) AS sizes FROM ch",
    "sampled_ratio": f"WITH {CHUNKED}, u AS (SELECT fp, max(length) AS l, sum(length) AS t FROM ch WHERE fp LIKE '0%' GROUP BY fp) SELECT sum(t) / sum(l) AS ratio FROM u",
    "edit_plan": f"WITH {FILES}, z AS (SELECT greatest(1, CAST(sum(n) AS BIGINT) // 256) AS slots FROM f), s AS (SELECT g, k, slots, md5('42|chain|0|' || g || '|' || k) AS digest FROM z, unnest(range(1, 10)) AS a(g), unnest(range(0, slots)) AS b(k)), r AS (SELECT *, row_number() OVER (PARTITION BY g ORDER BY digest) AS e FROM s) SELECT CAST(g AS INT) AS generation, CAST(k AS INT) AS slot, CAST(e AS INT) AS edit_no, CASE WHEN digest[1:1] < '8' THEN 'insert' ELSE 'delete' END AS kind FROM r WHERE e <= greatest(1, round(slots * 0.08))",
    "edited_names": "SELECT p_partkey, p_name[1:2] || 'edit' || p_name[7:] AS edited, CAST(levenshtein(p_name, p_name[1:2] || 'edit' || p_name[7:]) AS INT) AS distance FROM part",
    "source_members": "SELECT source, string_agg(lang, ',' ORDER BY lang) AS langs FROM (SELECT DISTINCT source, lang FROM documents) GROUP BY 1",
    "approx_ratio": f"WITH {CHUNKED} SELECT count(*) / count(DISTINCT fp) AS exact_ratio, true AS within FROM ch",
    "volume_files": "SELECT CAST(regexp_extract(source, '(\\d+)', 1) AS BIGINT) AS file_id, octet_length(encode(string_agg(text, chr(10) ORDER BY doc_id))) AS n_bytes, md5(string_agg(text, chr(10) ORDER BY doc_id)) AS content_md5 FROM documents GROUP BY source",
    "planned_lineages": f"WITH {cdc('rabin', files=RELEASES)}, u AS (SELECT lineage, fp, max(length) AS l, sum(length) AS t FROM chunks JOIN f USING (file_id) GROUP BY 1, 2) SELECT 'releases' AS dataset, lineage, sum(t) / sum(l) AS ratio, CASE WHEN sum(t) / sum(l) >= 1.2 THEN 'leap' ELSE 'regular' END AS choice FROM u GROUP BY lineage",
    "release_files": "WITH m AS (SELECT max(doc_id) + 1 AS n FROM documents), d AS (SELECT source, doc_id, text, r FROM documents, m, unnest(range(1, 11)) AS u(r) WHERE r >= doc_id * 10 // n + 1) SELECT source AS lineage, CAST(r AS INT) AS generation, octet_length(encode(string_agg(text, chr(10) ORDER BY doc_id))) AS n_bytes, md5(string_agg(text, chr(10) ORDER BY doc_id)) AS content_md5 FROM d GROUP BY 1, 2",
    "transcript_files": "WITH t AS (SELECT conv_id, turn, string_agg(text || chr(10), '') OVER (PARTITION BY conv_id ORDER BY turn) AS c FROM conversations) SELECT CAST(conv_id AS VARCHAR) AS lineage, CAST(turn AS INT) AS generation, octet_length(encode(c)) AS n_bytes, md5(c) AS content_md5 FROM t",
    "pages_files": "SELECT page_id AS file_id, octet_length(encode(coalesce(html, ''))) AS n_bytes, md5(coalesce(html, '')) AS content_md5 FROM pages",
    "snapshot_orders_files": "WITH x AS (SELECT year(min(o_orderdate)) AS y, max(o_orderdate) AS hi FROM orders), cuts AS (SELECT k, strftime(make_date(CAST(y AS BIGINT), 1, 1) + to_months(CAST(6 * (k + 1) AS INT)), '%Y-%m-%d') AS att FROM x, unnest(range(0, 60)) AS u(k)), lastk AS (SELECT min(k) AS k FROM cuts, x WHERE att > strftime(hi, '%Y-%m-%d')), d AS (SELECT c.k, o.*, concat_ws(',', o_orderkey, o_custkey, o_orderstatus, CAST(round(o_totalprice * 100) AS BIGINT), strftime(o_orderdate, '%Y-%m-%d'), o_orderpriority) AS line FROM orders o JOIN cuts c ON strftime(o_orderdate, '%Y-%m-%d') || '~' <= c.att WHERE c.k <= (SELECT k FROM lastk)) SELECT CAST(k AS INT) AS generation, octet_length(encode(string_agg(line, chr(10) ORDER BY o_orderdate, o_orderkey))) AS n_bytes, md5(string_agg(line, chr(10) ORDER BY o_orderdate, o_orderkey)) AS content_md5 FROM d GROUP BY k",
    "ingest_tumbling": "WITH n AS (SELECT count(*) AS n FROM documents), e AS (SELECT ts, user_id, octet_length(encode(coalesce(text, ''))) AS b FROM events, n JOIN documents ON doc_id = event_id % n) SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS files, CAST(sum(b) AS BIGINT) AS bytes FROM e GROUP BY 1",
    "ingest_sliding": "WITH n AS (SELECT count(*) AS n FROM documents), e AS (SELECT ts, octet_length(encode(coalesce(text, ''))) AS b FROM events, n JOIN documents ON doc_id = event_id % n) SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - to_hours(CAST(6 * k AS INT)), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS files, CAST(sum(b) AS BIGINT) AS bytes FROM e, unnest(range(0, 4)) AS u(k) GROUP BY 1",
    "ingest_session": "WITH n AS (SELECT count(*) AS n FROM documents), e AS (SELECT ts, user_id, octet_length(encode(coalesce(text, ''))) AS b FROM events, n JOIN documents ON doc_id = event_id % n), m AS (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS f FROM e), s AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM m) SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS files, CAST(sum(b) AS BIGINT) AS bytes FROM s GROUP BY user_id, k",
    "props_json_sizes": "SELECT event_type, count(*) AS events, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS k_sum, CAST(sum(octet_length(encode(props))) AS BIGINT) AS bytes FROM events GROUP BY 1",
    "device_throughput": f"WITH {CHUNKED}, w AS (SELECT sum(greatest(0, length - 128)) AS rolled FROM ch), u AS (SELECT fp, max(length) AS l, sum(length) AS t FROM ch GROUP BY fp), x AS (SELECT sum(t) AS t, sum(l) AS l FROM u), dv AS (SELECT * FROM (VALUES ('hdd', 138.0::DOUBLE), ('sata', 520.0::DOUBLE), ('nvme', 1200.0::DOUBLE)) AS v(device, w)) SELECT device, t / l AS ratio, t / 1e6 / greatest(rolled * (1 / 3.0::DOUBLE) / 1e6 / 250 + t * 0.33::DOUBLE / 1e6 / 250, l / 1e6 / dv.w) AS mb_s FROM x, dv, w",
    "file_assembly": "SELECT source, octet_length(encode(string_agg(text, chr(10) ORDER BY doc_id))) AS n_bytes, md5(string_agg(text, chr(10) ORDER BY doc_id)) AS content_md5 FROM documents GROUP BY 1",
    "lru_touch": "WITH e AS (SELECT user_id, CAST(event_id AS BIGINT) AS event_id, CAST(round(value) AS INT) AS v FROM events), l AS (SELECT *, [lag(v, 1) OVER w, lag(v, 2) OVER w, lag(v, 3) OVER w] AS o FROM e WINDOW w AS (PARTITION BY user_id ORDER BY event_id)) SELECT user_id, event_id, array_to_string(list_concat([v], list_filter(o, lambda x: x IS NOT NULL AND x <> v))[1:2], ',') AS items FROM l",
    "udf_boundaries": f"WITH {cdc('rabin')} SELECT file_id, array_to_string(list(CAST(\"offset\" + length AS VARCHAR) ORDER BY seq), ',') AS ends FROM chunks GROUP BY file_id",
    "udtf_chunks": f"WITH {cdc('rabin')} SELECT file_id, seq, \"offset\", length, fp FROM chunks",
    "udaf_hints": "WITH r AS (SELECT user_id, CAST(round(value) AS INT) AS s, max(event_id) AS att FROM events WHERE value IS NOT NULL GROUP BY 1, 2) SELECT user_id, array_to_string((list(CAST(s AS VARCHAR) ORDER BY att DESC, s DESC))[1:2], ',') AS hints FROM r GROUP BY 1",
    "sql_views": f"WITH {cdc('rabin')}, p AS (SELECT fp, count(*) AS refs FROM chunks GROUP BY fp) SELECT refs, count(*) AS fingerprints FROM p GROUP BY refs",
}
