"""SQL twins of the native operators' queries. The others have no form in SQL and are held against brute force in tests/llm."""

from __future__ import annotations

from .mixing import Mix
from .quality_rules import BINS, CLASSES, FUNCTION_WORDS, SCALE, SYMBOLS, Limits
from .url_filter import ALPHABET, HELD_OUT
from .url_filter import SYMBOLS as URL_SYMBOLS

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
ORACLES: dict[str, str] = {}


def _quoted(pattern: str) -> str:
    return "'" + pattern.replace("'", "''") + "'"


def _quality() -> str:
    m = Limits()
    less = lambda p: f"length(t) - length(regexp_replace(t, {_quoted(p)}, '', 'g'))"
    some = "[" + ", ".join(less(p) for p in CLASSES) + ", length(t) - length(array_to_string(w, ''))]"
    listed = "CASE g " + " ".join(f"WHEN '{g}' THEN [{', '.join(_quoted(x) for x in ws)}]" for g, ws in FUNCTION_WORDS.items()) + " END"
    k = len(CLASSES) + 2
    js = lambda p, q: f"sqrt(greatest(0.0, list_sum(list_transform(list_zip({p}, {q}), lambda z: CASE WHEN z[1] > 0 THEN z[1] * log2(2 * z[1] / (z[1] + z[2])) ELSE 0 END + CASE WHEN z[2] > 0 THEN z[2] * log2(2 * z[2] / (z[1] + z[2])) ELSE 0 END)) / 2))"
    return rf"""WITH d AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS t, CASE WHEN lang IN ('en', 'de', 'fr', 'es') THEN lang ELSE 'other' END AS g, {WORDS} AS w FROM documents),
      win AS (SELECT rid, i, w[i] AS a, w[i + 1] AS b, w[i + 2] AS c FROM (SELECT rid, w, unnest(range(1, len(w) - 1)) AS i FROM d)),
      dup AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, a, b, c) AS n FROM win) WHERE n > 1),
      rep AS (SELECT rid, count(DISTINCT p) AS n FROM (SELECT rid, unnest([i, i + 1, i + 2]) AS p FROM dup) GROUP BY rid),
      ln AS (SELECT *, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines, {some} AS few, {listed} AS listed FROM d),
      f AS (SELECT rid, doc_id, g, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars, CAST({less(f"[{SYMBOLS}]+")} AS BIGINT) AS n_symbols,
        CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines, length(t) AS chars, list_append(few, length(t) - list_sum(few)) AS cls,
        CASE WHEN g <> 'other' THEN list_transform(listed, lambda x: len(list_filter(w, lambda y: y = x))) END AS found, len(w) AS nw FROM ln),
      f2 AS (SELECT f.*, CAST(coalesce(rep.n, 0) AS BIGINT) AS n_repeat_words, CASE WHEN g <> 'other' THEN list_append(found, nw - list_sum(found)) END AS cw FROM f LEFT JOIN rep USING (rid)),
      sh AS (SELECT g, unnest(range(len(v))) AS b, unnest(v) AS v FROM (SELECT g, list_concat(list_transform(cls, lambda x: floor({SCALE} * x / greatest(chars, 1))), coalesce(list_transform(cw, lambda x: floor({SCALE} * x / greatest(nw, 1))), [])) AS v FROM f2 WHERE n_words >= {m.min_words})),
      med AS (SELECT g, b, min(v) AS v FROM (SELECT g, b, v, sum(count(*)) OVER (PARTITION BY g, b ORDER BY v) AS upto, sum(count(*)) OVER (PARTITION BY g, b) AS total FROM sh GROUP BY g, b, v) WHERE upto * 2 >= total GROUP BY g, b),
      arr AS (SELECT g, list(v ORDER BY b) AS v FROM med GROUP BY g),
      ref AS (SELECT g, list_transform(v[1:{k}], lambda x: x / greatest(list_sum(v[1:{k}]), 1)) AS q_cls, list_transform(v[{k + 1}:{k + BINS + 1}], lambda x: x / greatest(list_sum(v[{k + 1}:{k + BINS + 1}]), 1)) AS q_cw FROM arr),
      j AS (SELECT f2.*, sqrt(greatest(n_words, 1)) AS noise, n_words < {m.min_words} OR 100 * n_repeat_words > {m.max_repeat_pct} * n_words AS base_failed,
        {js("list_transform(cls, lambda x: x / greatest(chars, 1))", "q_cls")} AS dc, CASE WHEN cw IS NOT NULL THEN {js("list_transform(cw, lambda x: x / greatest(nw, 1))", "q_cw")} END AS dw FROM f2 LEFT JOIN ref USING (g))
      SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
        NOT base_failed AND NOT (n_words >= {m.min_words} AND (coalesce(dc > {m.class_base} + {m.class_slack} / noise, false) OR coalesce(dw > {m.word_base} + {m.word_slack} / noise, false))) AS kept FROM j"""


def _mixing() -> str:
    m = Mix()
    unit = lambda x: f"CAST('0x' || substr(md5({x}), 1, 8) AS BIGINT)"
    weights = ", ".join(f"{float(w)}::DOUBLE" for w in m.weights)
    return f"""WITH d AS (SELECT doc_id, source, coalesce('s' || source, '') AS skey, CAST(len({WORDS}) AS BIGINT) AS size, {unit(f"'{m.seed}/' || coalesce(CAST(doc_id AS VARCHAR), 'null/' || coalesce(text, ''))")} AS hash FROM documents),
      s AS (SELECT skey, any_value(source) AS source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY skey),
      w AS (SELECT *, source_size * {float(m.most)}::DOUBLE AS cap, [{weights}][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % {len(m.weights)}] AS weight FROM s),
      l AS (SELECT *, cap / weight AS ratio, (sum(source_size) OVER () - coalesce(sum(cap) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0.0))
        / sum(weight) OVER (ORDER BY cap / weight, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS level FROM w),
      t AS (SELECT skey, source_size, least(cap, (SELECT level FROM l WHERE ratio >= level ORDER BY ratio, level LIMIT 1) * weight) AS target, {unit(f"'{m.seed}@' || skey")} / 4294967296.0::DOUBLE AS start FROM l),
      r AS (SELECT doc_id, size, source_size, target, start, CASE WHEN source_size > 0 THEN target / source_size ELSE 1.0::DOUBLE END AS rate,
        row_number() OVER (PARTITION BY skey ORDER BY floor(4 * sqrt(size::DOUBLE)), hash % {m.buckets}, size, hash, doc_id) AS rank FROM d JOIN t USING (skey))
      SELECT doc_id, size, source_size, target, CAST(size * (floor(rank::DOUBLE * rate + start) - floor((rank - 1)::DOUBLE * rate + start)) AS BIGINT) AS taken FROM r"""


def _urls() -> str:
    a = ALPHABET
    lower = lambda x: f"translate({x}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
    fits = lambda h: f"(host = '{h}' OR ends_with(host, '.{h}'))"
    rules = [("www.example.com", "/en/", "allow"), ("example.com", "/en/", "block"), ("net", "/es/", "block"), ("net", "/fr/", "block"), ("com", "/", "allow")]
    pick = lambda value: "CASE " + " ".join(f"WHEN {fits(h)} AND starts_with(path, '{p}') THEN '{value(h, p, v)}'" for h, p, v in rules) + " END"
    sub = lambda c: f"CASE WHEN instr('{URL_SYMBOLS}', {c}) > 0 THEN instr('{URL_SYMBOLS}', {c}) ELSE {a - 1} END"
    return f"""WITH u AS (SELECT row_number() OVER () AS rid, page_id, coalesce({lower("regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1)")}, '') AS host, coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*(/[^?#]*)', 1), '') AS path FROM pages),
      j0 AS (SELECT *, {pick(lambda h, p, v: h + p)} AS rule, {pick(lambda h, p, v: v)} AS ruled, CAST('0x' || substr(md5(host || {lower("path")}), 1, 8) AS BIGINT) % {HELD_OUT} = 0 AS held FROM u),
      few AS (SELECT coalesce(min(least(o, w)), 0) = 0 AS few FROM (SELECT count_if(held) AS o, count_if(NOT held) AS w FROM j0 WHERE ruled IS NOT NULL GROUP BY ruled)),
      j AS (SELECT j0.*, NOT held OR few AS of_models, held OR few AS of_threshold FROM j0, few),
      c AS (SELECT rid, ruled, of_models, list_concat([0, 0], list_transform(list_filter(string_split(host || {lower("path")}, ''), lambda x: x <> ''), lambda x: {sub("x")})) AS codes FROM j),
      k AS (SELECT rid, ruled, of_models, codes[i] * {a * a} + codes[i + 1] * {a} + codes[i + 2] AS k FROM (SELECT rid, ruled, of_models, codes, unnest(range(1, len(codes) - 1)) AS i FROM c)),
      c3 AS (SELECT ruled, k, count(*) AS c3 FROM k WHERE ruled IS NOT NULL AND of_models GROUP BY ALL),
      g0 AS (SELECT r.ruled, x.k, x.k % {a * a} AS k2, x.k % {a} AS k1, x.k // {a} AS h3, (x.k % {a * a}) // {a} AS h2, coalesce(c3, 0) AS c3 FROM range({a**3}) x(k) CROSS JOIN (VALUES ('allow'), ('block')) r(ruled) LEFT JOIN c3 ON c3.k = x.k AND c3.ruled = r.ruled),
      g1 AS (SELECT *, sum(c3) OVER (PARTITION BY ruled, k2) AS c2, sum(c3) OVER (PARTITION BY ruled, k1) AS c1, sum(c3) OVER (PARTITION BY ruled, h3) AS n3, sum((c3 > 0)::INT) OVER (PARTITION BY ruled, h3) AS t3 FROM g0),
      g2 AS (SELECT *, sum(CASE WHEN k < {a * a} THEN c2 END) OVER (PARTITION BY ruled, h2) AS n2, sum(CASE WHEN k < {a * a} AND c2 > 0 THEN 1 ELSE 0 END) OVER (PARTITION BY ruled, h2) AS t2 FROM g1),
      g3 AS (SELECT *, sum(CASE WHEN k < {a} THEN c1 END) OVER (PARTITION BY ruled) AS n1, sum(CASE WHEN k < {a} AND c1 > 0 THEN 1 ELSE 0 END) OVER (PARTITION BY ruled) AS t1 FROM g2),
      p1 AS (SELECT *, (c1 + t1 / {float(a - 1)}::DOUBLE) / nullif(n1 + t1, 0)::DOUBLE AS p1 FROM g3),
      p2 AS (SELECT *, CASE WHEN n2 > 0 THEN (c2 + t2 * p1) / (n2 + t2)::DOUBLE ELSE p1 END AS p2 FROM p1),
      p3 AS (SELECT ruled, k, CASE WHEN n3 > 0 THEN (c3 + t3 * p2) / (n3 + t3)::DOUBLE ELSE p2 END AS p3 FROM p2),
      m AS (SELECT k, coalesce(max(CASE WHEN ruled = 'allow' THEN ln(p3) END) - max(CASE WHEN ruled = 'block' THEN ln(p3) END), 0.0) AS v FROM p3 GROUP BY k),
      s AS (SELECT rid, sum(v) / count(*) AS score FROM k JOIN m USING (k) GROUP BY rid),
      js AS (SELECT j.*, coalesce(score, 0.0) AS score FROM j LEFT JOIN s USING (rid)),
      t AS (SELECT coalesce((ma * sb + mb * sa) / nullif(sa + sb, 0), (ma + mb) / 2) AS threshold FROM (SELECT avg(CASE WHEN ruled = 'allow' THEN score END) AS ma, stddev_pop(CASE WHEN ruled = 'allow' THEN score END) AS sa,
        avg(CASE WHEN ruled = 'block' THEN score END) AS mb, stddev_pop(CASE WHEN ruled = 'block' THEN score END) AS sb FROM js WHERE of_threshold))
      SELECT page_id, host, path, rule, coalesce(ruled, CASE WHEN score < threshold THEN 'block' ELSE 'allow' END) AS verdict FROM js, t"""


ORACLES["op4_quality_rules"] = _quality()
ORACLES["op8_mix_sources"] = _mixing()
ORACLES["op9_url_filter"] = _urls()
