"""DuckDB statements for the registered queries of this folder that SQL can state in full, written from what each must return."""

from __future__ import annotations

from . import license_scan, minhash_dedup, mixing, quality_rules, secret_scan, sharding

BLANK = r"[ \t\n\v\f\r]+"
LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"


def words(text: str, separator: str = BLANK) -> str:
    return f"list_filter(string_split_regex(coalesce({text}, ''), '{separator}'), lambda w: w <> '')"


def quoted(text: str) -> str:
    return "'" + text.replace("'", "''") + "'"


def shards() -> str:
    def jump(most: int) -> str:
        draw = "((('0x' || substr(md5(concat_ws(':', doc_id::VARCHAR, s.next::VARCHAR)), 1, 8))::BIGINT >> 1) + 1) / 2147483648.0::DOUBLE"
        step = f"CASE WHEN s.next < {most} THEN {{'shard': s.next, 'next': least(floor((s.next + 1)::DOUBLE / ({draw})), {most})::BIGINT}} ELSE s END"
        return f"list_reduce(range({most + 1}), lambda s, _: {step}, {{'shard': (-1)::BIGINT, 'next': 0::BIGINT}}).shard::INTEGER"

    return f"""
    WITH crc AS (SELECT list_transform(range(256), lambda i: list_reduce(range(8), lambda c, _: CASE WHEN c & 1 = 1 THEN xor(c >> 1, 3988292384) ELSE c >> 1 END, i)) AS t),
    body AS (SELECT doc_id, octet_length(encode(coalesce(text, ''))) + {sharding.OVERHEAD} AS size, hex(encode(coalesce(text, ''))) AS h FROM documents),
    bytes AS (SELECT doc_id, size, list_transform(range(0, length(h), 2), lambda i: ('0x' || substr(h, i + 1, 2))::BIGINT) AS b FROM body),
    every AS (SELECT doc_id, size::BIGINT AS size, xor(list_reduce(b, lambda c, x: xor(c >> 8, crc.t[(xor(c, x) & 255) + 1]), 4294967295), 4294967295) AS text_crc32,
      {jump(sharding.SHARDS)} AS shard, {jump(sharding.SHARDS + 1)} AS grown_shard FROM bytes, crc)
    SELECT doc_id, size, text_crc32, 'key' AS law, shard,
      row_number() OVER (PARTITION BY shard ORDER BY md5(coalesce(doc_id::VARCHAR, '')), doc_id, text_crc32, size) - 1 AS slot, grown_shard
    FROM every"""


def quality() -> str:
    q = quality_rules
    over = ", ".join(f"count(*) FILTER (WHERE badness > {c}) AS o{i}" for i, c in enumerate(q.CUTOFFS))
    tried = " UNION ALL ".join(f"SELECT stratum, n, {c}::DOUBLE AS cutoff, o{i} AS k FROM counts" for i, c in enumerate(q.CUTOFFS))
    tail = f"CASE WHEN k >= n * {q.RISK} THEN 1.0 ELSE list_sum(list_transform(range(0, k + 1), lambda i: exp(lgamma(n + 1) - lgamma(i + 1) - lgamma(n - i + 1) + i * ln({q.RISK}) + (n - i) * ln(1 - {q.RISK})))) END"
    return f"""
    WITH d AS (SELECT row_number() OVER () AS r, doc_id, lang, coalesce(text, '') AS text, {words('text')} AS w,
        list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^ \\t\\n\\v\\f\\r]')) AS lines FROM documents),
    grams AS (SELECT r, i, w[i] AS a, w[i + 1] AS b, w[i + 2] AS c FROM (SELECT r, w, unnest(range(1, len(w) - 1)) AS i FROM d)),
    twice AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS n FROM grams) WHERE n > 1),
    covered AS (SELECT r, sum(least(coalesce(after - i, 3), 3)) AS n FROM (SELECT r, i, lead(i) OVER (PARTITION BY r ORDER BY i) AS after FROM twice) GROUP BY r),
    f AS (SELECT d.doc_id, d.lang AS stratum, len(w) AS n_words, length(regexp_replace(text, '{BLANK}', '', 'g')) AS word_chars,
        length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS n_symbols, len(lines) - len(list_distinct(lines)) AS n_dup_lines,
        coalesce(covered.n, 0) AS n_repeat_words, length(text) - length(replace(text, '!', '')) AS shouts, len(lines) AS n_lines
      FROM d LEFT JOIN covered USING (r)),
    scored AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
        n_symbols / greatest(n_words, 1) + shouts / greatest(n_words, 1) + n_dup_lines / greatest(n_lines, 1) + n_repeat_words / greatest(n_words, 1) AS badness FROM f),
    good AS (SELECT stratum, badness FROM scored JOIN (SELECT doc_id FROM labels GROUP BY doc_id HAVING max(quality) = 1) USING (doc_id) WHERE NOT base_failed),
    counts AS (SELECT stratum, count(*) AS n, {over} FROM good GROUP BY stratum),
    tried AS (SELECT *, {tail} <= {q.ERROR} / (SELECT count(*) FROM counts) AS passes FROM ({tried})),
    cut AS (SELECT stratum, min(cutoff) AS cutoff FROM tried t WHERE passes
        AND NOT EXISTS (SELECT 1 FROM tried o WHERE o.stratum IS NOT DISTINCT FROM t.stratum AND NOT o.passes AND o.cutoff >= t.cutoff) GROUP BY stratum)
    SELECT doc_id, n_words::BIGINT AS n_words, word_chars::BIGINT AS word_chars, n_symbols::BIGINT AS n_symbols, n_dup_lines::BIGINT AS n_dup_lines,
      n_repeat_words::BIGINT AS n_repeat_words, base_failed, NOT base_failed AND (cutoff IS NULL OR badness <= cutoff) AS kept, badness, cutoff
    FROM scored s LEFT JOIN cut ON s.stratum IS NOT DISTINCT FROM cut.stratum"""


def mix() -> str:
    m = mixing
    weight = f"[{', '.join(f'{w}.0' for w in m.WEIGHTS)}][number % {len(m.WEIGHTS)} + 1]::DOUBLE"
    return f"""
    WITH d AS (SELECT doc_id, source, len({words('text')})::BIGINT AS size FROM documents),
    t AS (SELECT source, sum(size)::DOUBLE AS source_size, row_number() OVER (ORDER BY encode(source) NULLS LAST) - 1 AS number FROM d GROUP BY source),
    w AS (SELECT *, {weight} AS weight, source_size * {m.MOST}.0 AS most FROM t),
    tries AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(most) OVER (o ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
        / sum(weight) OVER (o ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w WINDOW o AS (ORDER BY most / weight, number)),
    best AS (SELECT max(level) AS level FROM tries WHERE most / weight = (SELECT min(most / weight) FROM tries WHERE level * weight <= most)),
    s AS (SELECT source, source_size, least(weight * (SELECT level FROM best), most) AS target FROM w),
    b AS (SELECT *, greatest(floor(least(source_size, target) / {m.BLOCKS}), 1)::BIGINT AS block FROM s),
    c AS (SELECT *, ceil(source_size / block)::BIGINT AS blocks FROM b),
    e AS (SELECT *, least(floor(target / block + 0.5), {m.MOST} * blocks)::BIGINT AS wanted FROM c),
    placed AS (SELECT d.doc_id, d.size, e.* EXCLUDE (source),
        coalesce(sum(d.size) OVER (PARTITION BY d.source ORDER BY md5(concat_ws(':', doc_id::VARCHAR, d.size::VARCHAR)) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS start
      FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source)
    SELECT doc_id, size, source_size::BIGINT AS source_size, target,
      CASE WHEN size = 0 THEN 0 ELSE size * (wanted // blocks) + greatest(0, least(start + size, (wanted % blocks) * block) - start) END::BIGINT AS taken
    FROM placed"""


def secrets() -> str:
    parts = []
    for rank, r in enumerate(secret_scan.RULES):
        pattern = quoted(r.pattern.replace(r"\x20", " "))
        parts.append(f"""SELECT r, {rank} AS rank, {quoted(r.kind)} AS kind, unnest(found) AS m, unnest(groups) AS g, unnest(gaps[1:len(found)]) AS gap, generate_subscripts(found, 1) AS i FROM
          (SELECT r, regexp_extract_all(text, {pattern}, 0) AS found, regexp_extract_all(text, {pattern}, {r.group}) AS groups,
           list_transform(string_split_regex(text, {pattern}), lambda x: length(x)) AS gaps FROM d WHERE regexp_matches(text, {pattern})) WHERE len(found) > 0""")
    least = f"[{', '.join(str(r.least) for r in secret_scan.RULES)}][rank + 1]"
    count = lambda k: f"count(*) FILTER (WHERE kind = '{k}')"
    listed = lambda where: f"coalesce(string_agg(kind || ':' || start || ':' || stop, ',' ORDER BY start, rank){where}, '')"
    base = ", ".join(quoted(r.kind) for r in secret_scan.BASE)
    return f"""
    WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS text FROM documents),
    m AS ({' UNION ALL '.join(parts)}),
    placed AS (SELECT r, rank, kind, g, length(m) AS size, sum(gap + length(m)) OVER (PARTITION BY r, rank ORDER BY i) AS stop FROM m),
    spans AS (SELECT r, rank, kind, (stop - size)::BIGINT AS start, stop::BIGINT AS stop FROM placed WHERE length(g) >= {least}),
    each AS (SELECT r, {', '.join(f"{count(x.kind)} AS n_{x.kind}" for x in secret_scan.BASE)}, {listed(f" FILTER (WHERE kind IN ({base}))")} AS base, {listed('')} AS spans FROM spans GROUP BY r)
    SELECT doc_id, {', '.join(f"coalesce(n_{x.kind}, 0) AS n_{x.kind}" for x in secret_scan.BASE)}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans
    FROM d LEFT JOIN each USING (r)"""


def near_duplicates() -> str:
    p, n = minhash_dedup.PLAN, minhash_dedup.SHINGLE
    return f"""
    WITH RECURSIVE d AS (SELECT row_number() OVER (ORDER BY doc_id) AS r, doc_id, {words(LOWER.format('text'))} AS w FROM documents),
    sets AS (SELECT r, doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < {n} THEN [md5(array_to_string(w, ' '))]
        ELSE list_transform(range(1, len(w) - {n - 2}), lambda i: md5(array_to_string(w[i:i + {n - 1}], ' '))) END)) AS s FROM d),
    classes AS (SELECT s, min(r) AS c, len(s) AS n FROM sets WHERE len(s) > 0 GROUP BY s),
    items AS (SELECT c, n, unnest(s) AS x FROM classes),
    pairs AS (SELECT a.c AS a, b.c AS b FROM items a JOIN items b ON a.x = b.x AND a.c < b.c AND {p.den} * least(a.n, b.n) >= {p.num} * greatest(a.n, b.n)
      GROUP BY a.c, b.c, a.n, b.n HAVING {p.den} * count(*) >= {p.num} * (a.n + b.n - count(*))),
    both_ways AS (SELECT a, b FROM pairs UNION ALL SELECT b, a FROM pairs),
    reach AS (SELECT c AS a, c AS b FROM classes UNION SELECT reach.a, e.b FROM reach JOIN both_ways e ON reach.b = e.a),
    low AS (SELECT a AS c, min(b) AS root FROM reach GROUP BY a)
    SELECT sets.doc_id, len(sets.s)::BIGINT AS n_shingles, coalesce(first.doc_id, sets.doc_id) AS component_id, coalesce(first.doc_id, sets.doc_id) = sets.doc_id AS kept
    FROM sets LEFT JOIN classes ON sets.s = classes.s LEFT JOIN low ON classes.c = low.c LEFT JOIN d first ON first.r = low.root"""


def licences() -> str:
    m = license_scan
    known = ", ".join("(" + ", ".join(str(x).lower() if isinstance(x, bool) else quoted(x) if isinstance(x, str) else str(x) for x in r) + ")" for r in m.template_rows())
    near = f"coalesce(abs(diagonal - lag(diagonal) OVER o) <= {m.GAP} AND lo - lag(hi) OVER o <= size, false)"
    named = lambda c: f"coalesce(array_to_string(list_sort(list_distinct(list(label){c})), ','), '')"
    return f"""
    WITH t(template, label, base, size, spot, a, b) AS (VALUES {known}),
    d AS (SELECT row_number() OVER () AS r, doc_id, {words(LOWER.format('text'), m.BREAKS)} AS w FROM documents),
    grams AS (SELECT r, i - 1 AS place, w[i] AS a, w[i + 1] AS b FROM (SELECT r, w, unnest(range(1, len(w))) AS i FROM d)),
    hits AS (SELECT *, place - spot AS diagonal FROM grams JOIN t USING (a, b)),
    votes AS (SELECT r, template, label, base, size, diagonal, count(DISTINCT place) AS votes, min(place) AS lo, max(place) AS hi, list(DISTINCT spot) AS ats
      FROM hits GROUP BY r, template, label, base, size, diagonal),
    near AS (SELECT *, {near} AS near FROM votes WHERE size > {m.EXACT_WORDS} WINDOW o AS (PARTITION BY r, template ORDER BY lo, diagonal)),
    runs AS (SELECT *, sum(CASE WHEN near THEN 0 ELSE 1 END) OVER (PARTITION BY r, template ORDER BY lo, diagonal ROWS UNBOUNDED PRECEDING) AS run FROM near),
    merged AS (SELECT r, label, base, size, flatten(list(ats)) AS ats, min(lo) AS start, max(hi) + 2 AS stop FROM runs GROUP BY r, template, label, base, size, run HAVING max(votes) < size - 1),
    met AS (SELECT *, len(list_distinct(list_concat(ats, list_transform(ats, lambda p: p + 1)))) AS met FROM merged),
    spans AS (SELECT r, label, base, diagonal AS start, 1.0::DOUBLE AS similarity FROM votes WHERE votes = size - 1
      UNION ALL SELECT r, label, base, start, met / (size + stop - start - met) FROM met WHERE met / (size + stop - start - met) >= {m.COVER}),
    each AS (SELECT r, count(*) FILTER (WHERE base) AS n_base, min(start) FILTER (WHERE base) AS first_word, max(start) FILTER (WHERE base) AS last_word,
      {named(' FILTER (WHERE base)')} AS base_labels, {named('')} AS labels, max(similarity) AS score FROM spans GROUP BY r)
    SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_base, 0) AS n_base, first_word, last_word, coalesce(base_labels, '') AS base_labels,
      coalesce(labels, '') AS labels, coalesce(score, 0.0) AS score FROM d LEFT JOIN each USING (r)"""


ORACLES: dict[str, str] = {
    "op2_license_scan": licences(),
    "op5_jump_shards": shards(),
    "op6_quality_rules": quality(),
    "op7_mix_sources": mix(),
    "op9_secret_scan": secrets(),
    "op10_minhash_dedup": near_duplicates(),
}
