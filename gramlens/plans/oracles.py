"""The registered queries as SQL for DuckDB, composed of common table expressions."""

from __future__ import annotations

from gramlens.functions.mappings import IDENTITY, Mapping
from gramlens.plans import settings as S

SID = "doc_id * 100000000 + line_no * 10000 + piece_no"


def corpus(where: str = "TRUE") -> str:
    return f"""
lines AS (SELECT doc_id, CAST(p - 1 AS BIGINT) AS line_no, lang AS language, source, line AS text FROM (
  SELECT doc_id, lang, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS p
  FROM documents WHERE {where}) WHERE trim(line) <> ''),
numbered AS (SELECT *, row_number() OVER (PARTITION BY language ORDER BY doc_id, line_no, text) AS ordinal FROM lines),
leftover AS (SELECT language, sum(strlen(text)) AS b FROM numbered WHERE ordinal % {S.STRIDE} <> 0 GROUP BY language),
parts AS (SELECT n.*, CASE WHEN ordinal % {S.STRIDE} = 0 THEN 'test' WHEN b > {S.DEV_MIN_BYTES} AND (ordinal - ordinal // {S.STRIDE}) % {S.STRIDE} = 0 THEN 'dev' ELSE 'train' END AS split
  FROM numbered n JOIN leftover USING (language))"""


def pieces(width: int, split: str = "test", name: str = "pieces") -> str:
    return f"""
{name}_folded AS (SELECT doc_id, line_no, ordinal, language, string_split(list_reduce(flatten(list_transform(list_filter(string_split(text, ' '), lambda w: w <> ''),
    lambda w: list_transform(range(0, (length(w) - 1) // {width} + 1), lambda k: substring(w, k * {width} + 1, {width})))),
    lambda a, w: CASE WHEN length(regexp_extract(a, '[^\\n]*$')) + 1 + length(w) <= {width} THEN a || ' ' || w ELSE a || chr(10) || w END), chr(10)) AS ps
  FROM parts WHERE split = '{split}'),
{name} AS (SELECT doc_id, line_no, ordinal, CAST(q - 1 AS INTEGER) AS piece_no, language, text, strlen(text) AS n_bytes FROM (
  SELECT doc_id, line_no, ordinal, language, unnest(ps) AS text, generate_subscripts(ps, 1) AS q FROM {name}_folded))"""


def strings(size: tuple[int, int] = S.WIDE, split: str = "test", name: str = "strs") -> str:
    width, least = size
    return pieces(width, split, f"{name}_pieces") + f""",
{name}_long AS (SELECT *, row_number() OVER (PARTITION BY language ORDER BY doc_id, line_no, piece_no) AS r FROM {name}_pieces WHERE n_bytes >= {least}),
{name} AS (SELECT {SID} AS sid, doc_id, line_no, ordinal, piece_no, language, text, n_bytes FROM {name}_long
  WHERE r <= {S.MAX_STRINGS} AND language IN (SELECT language FROM {name}_long WHERE r <= {S.MAX_STRINGS} GROUP BY language HAVING count(*) >= {S.MIN_STRINGS}))"""


def train(most: int = S.TRAIN_BYTES, model: str = "language") -> str:
    return f"""
train AS (SELECT * FROM (SELECT *, {model} AS model_id, sum(strlen(text)) OVER (PARTITION BY {model} ORDER BY doc_id, line_no) AS upto FROM parts WHERE split = 'train') WHERE upto <= {most})"""


def _byte_grams(source: str, key: str, lo: int, hi: int, blanks: bool) -> str:
    text = "trim(regexp_replace(text, '[ \\t]+', ' ', 'g'), ' ')" if blanks else "text"
    sizes = ", ".join(map(str, range(lo, hi + 1)))
    return f"""SELECT {key}, n, substring(h, 2 * i - 1, 2 * n) AS gram FROM (SELECT {key}, n, h, unnest(range(1, length(h) // 2 - n + 2)) AS i
  FROM (SELECT {key}, hex(encode({text})) AS h FROM {source}) s, (SELECT CAST(unnest([{sizes}]) AS INTEGER) AS n) ns)"""


def _char_grams(source: str, key: str, lo: int, hi: int) -> str:
    sizes = ", ".join(map(str, range(lo, hi + 1)))
    return f"""SELECT {key}, n, hex(encode(substring(text, i, n))) AS gram FROM (SELECT {key}, n, text, unnest(range(1, length(text) - n + 2)) AS i FROM {source}, (SELECT CAST(unnest([{sizes}]) AS INTEGER) AS n) ns)"""


def byte_model(lo: int, hi: int, size: int, blanks: bool = False) -> str:
    return f"""
counts AS (SELECT model_id, n, gram, count(*) AS cnt FROM ({_byte_grams('train', 'model_id', lo, hi, blanks)}) GROUP BY ALL),
model AS (SELECT * FROM (SELECT *, cnt / sum(cnt) OVER (PARTITION BY model_id, n) AS p, row_number() OVER (PARTITION BY model_id ORDER BY cnt DESC, gram) AS rnk FROM counts) WHERE rnk <= {size})"""


def char_model(lo: int, hi: int, size: int | None) -> str:
    limit = "" if size is None else f"WHERE rnk <= {size}"
    return f"""
counts AS (SELECT model_id, n, gram, count(*) AS cnt FROM ({_char_grams('train', 'model_id', lo, hi)}) GROUP BY ALL),
model AS (SELECT * FROM (SELECT *, cnt / sum(cnt) OVER (PARTITION BY model_id, n) AS p, row_number() OVER (PARTITION BY model_id ORDER BY cnt DESC, gram) AS rnk FROM counts) {limit})"""


def maps(grid: list[Mapping]) -> str:
    rows = ", ".join(f"({k}, '{m.kind}', {'NULL' if m.param is None else m.param})" for k, m in enumerate(grid))
    return f"""
maps AS (SELECT k, kind, CAST(param AS DOUBLE) AS param FROM (VALUES {rows}) AS v(k, kind, param))"""


def mapped(x: str) -> str:
    return f"""CASE kind WHEN 'gamma' THEN pow({x}, param) WHEN 'loglike' THEN ln(1 + pow(10, param) * {x}) / ln(1 + pow(10, param))
  WHEN 'inverse_loglike' THEN (exp({x} * ln(1 + pow(10, param))) - 1) / pow(10, param) ELSE {x} END"""


def linear_scores(lo: int, hi: int, weight: str, blanks: bool) -> str:
    return f"""
bag AS (SELECT sid, n, gram, count(*) AS c FROM ({_byte_grams('strs', 'sid', lo, hi, blanks)}) GROUP BY ALL),
valued AS (SELECT k, model_id, n, gram, {weight} * ({mapped('p')}) AS v FROM model, maps),
scores AS (SELECT k, sid, model_id, sum(c * v) AS score FROM bag JOIN valued USING (n, gram) GROUP BY ALL)"""


def rank_scores(lo: int, hi: int, size: int, most: str = "(SELECT max(c) FROM (SELECT count(*) AS c FROM model GROUP BY model_id))", absent: str = "either") -> str:
    return f"""
own AS (SELECT * FROM (SELECT sid, gram, row_number() OVER (PARTITION BY sid ORDER BY count(*) DESC, gram) AS rnk FROM ({_char_grams('strs', 'sid', lo, hi)}) GROUP BY sid, gram) WHERE rnk <= {size}),
most AS (SELECT CAST({most} AS BIGINT) AS top),
met AS (SELECT sid, model_id, abs(o.rnk - m.rnk) AS d FROM own o JOIN model m USING (gram)),
paid AS (SELECT k, sid, model_id, sum(CASE WHEN kind = 'identity' THEN d ELSE floor(({mapped('(least(d, top) / top)')}) * top + 0.5) END) AS paid, count(*) AS common FROM met, most, maps GROUP BY ALL),
scores AS (SELECT c.k, a.sid, b.model_id, CAST(coalesce(paid, 0) + top * (mine - coalesce(common, 0){' + theirs - coalesce(common, 0)' if absent == 'either' else ''}) AS DOUBLE) AS score
  FROM (SELECT sid, count(*) AS mine FROM own GROUP BY sid) a, (SELECT model_id, count(*) AS theirs FROM model GROUP BY model_id) b, (SELECT k FROM maps) c, most LEFT JOIN paid p ON p.sid = a.sid AND p.model_id = b.model_id AND p.k = c.k)"""


def bayes_scores(lo: int, hi: int, offset: float) -> str:
    return f"""
bag AS (SELECT sid, gram, count(*) AS c FROM ({_char_grams('strs', 'sid', lo, hi)}) GROUP BY ALL),
total AS (SELECT sid, sum(c) AS whole FROM bag GROUP BY sid),
valued AS (SELECT k, model_id, gram, ln(({mapped('p')}) + {offset!r}) AS v FROM model, maps),
known AS (SELECT k, sid, model_id, sum(c * v) AS s, sum(c) AS n FROM bag JOIN valued USING (gram) GROUP BY ALL),
scores AS (SELECT c.k, t.sid, m.model_id, coalesce(s, 0) + (whole - coalesce(n, 0)) * ln({offset!r}) AS score
  FROM total t, (SELECT DISTINCT model_id FROM model) m, (SELECT k FROM maps) c LEFT JOIN known w ON w.sid = t.sid AND w.model_id = m.model_id AND w.k = c.k)"""


def sampled_scores(f: str, trials: int = 7, draws: int = 1000, every: int = 5, stop: float = 0.99999, early: int = 100) -> str:
    """The drawn form: draws by md5; trials that are undecided after `early` draws are carried on to all of them."""
    def uniform(last: str) -> str:
        return f"((CAST(('0x' || substring(md5('0:' || who || ':' || trial || ':' || {last}), 1, 12)) AS BIGINT) + 0.5) / 281474976710656.0)"

    def stage(name: str, source: str, most: int) -> str:
        return f"""
{name}_drawn AS (SELECT sid, trial, draw, off, CAST(floor({uniform('draw')} * size) AS BIGINT) AS k FROM (SELECT *, unnest(range(1, {most + 1})) AS draw FROM {source})),
{name}_l AS (SELECT d.sid, trial, m.model_id, least(((draw + {every - 1}) // {every}) * {every}, {draws}) AS stretch, sum(ln(coalesce(v.v, 0) + off)) AS l
  FROM {name}_drawn d JOIN places b ON b.sid = d.sid AND b.k = d.k CROSS JOIN (SELECT DISTINCT model_id FROM model) m LEFT JOIN valued v ON v.model_id = m.model_id AND v.gram = b.gram GROUP BY ALL),
{name}_s AS (SELECT sid, trial, model_id, stretch, sum(l) OVER (PARTITION BY sid, trial, model_id ORDER BY stretch) AS l FROM {name}_l),
{name}_e AS (SELECT *, exp(l - max(l) OVER (PARTITION BY sid, trial, stretch)) AS e FROM {name}_s),
{name}_p AS (SELECT sid, trial, model_id, stretch, e / sum(e) OVER (PARTITION BY sid, trial, stretch) AS p FROM {name}_e),
{name}_end AS (SELECT sid, trial, min(stretch) AS stretch FROM {name}_p WHERE p > {stop!r} OR stretch = {draws} GROUP BY ALL)"""
    return f"""
places AS (SELECT sid, gram, row_number() OVER (PARTITION BY sid ORDER BY n, i) - 1 AS k FROM (SELECT sid, n, i, hex(encode(substring(text, i, n))) AS gram FROM (SELECT sid, n, text, unnest(range(1, length(text) - n + 2)) AS i FROM strs, (SELECT CAST(unnest([1, 2, 3]) AS INTEGER) AS n) ns))),
valued AS (SELECT model_id, gram, {f} AS v FROM model),
named AS (SELECT sid, CAST(('0x' || substring(md5(language || ':' || ordinal || ':' || piece_no), 1, 15)) AS BIGINT) AS who FROM strs),
tried AS (SELECT sid, who, trial, size, greatest(5e-6 + 5e-7 * sqrt(-2 * ln({uniform("'a'")})) * cos(2 * pi() * {uniform("'b'")}), 1e-12) AS off
  FROM named JOIN (SELECT sid, count(*) AS size FROM places GROUP BY sid) USING (sid), unnest(range(1, {trials + 1})) AS u(trial)),{stage('first', 'tried', early)},
undecided AS (SELECT * FROM tried ANTI JOIN first_end USING (sid, trial)),{stage('whole', 'undecided', draws)},
ended AS (SELECT sid, trial, model_id, stretch, p FROM first_p JOIN first_end USING (sid, trial, stretch) UNION ALL SELECT sid, trial, model_id, stretch, p FROM whole_p JOIN whole_end USING (sid, trial, stretch)),
scores AS (SELECT 0 AS k, sid, model_id, avg(p) AS score FROM ended GROUP BY sid, model_id)"""


def _crc_table() -> list[int]:
    out = []
    for i in range(256):
        for _ in range(8):
            i = i >> 1 ^ (0xEDB88320 if i & 1 else 0)
        out.append(i)
    return out


def _barrier(source: str, key: str) -> str:
    return f"""SELECT {key}, substring(h, 2 * i - 1, 12) AS gram FROM (SELECT {key}, h, unnest(range(1, length(h) // 2 + 1)) AS i FROM (SELECT {key}, hex(encode(unnest(string_split_regex(text, '[[:cntrl:]]+| {{2,}}')))) AS h FROM {source}))"""


def slots(grams: str, slot_count: int) -> str:
    """Slots of the distinct grams of a table."""
    table = "[" + ", ".join(map(str, _crc_table())) + "]"
    return f"""
crc AS (SELECT {table} AS t),
slots AS (SELECT gram, CAST(xor(list_reduce(list_transform(range(0, length(gram) // 2), lambda i: CAST(('0x' || substring(gram, 2 * i + 1, 2)) AS BIGINT)),
  lambda c, b: xor(c >> 8, t[(xor(c, b) & 255) + 1]), CAST(4294967295 AS BIGINT)), 4294967295) % {slot_count} AS INTEGER) AS slot FROM (SELECT DISTINCT gram FROM ({grams})), crc)"""


def hash_tables(top: int = 1500, slot_count: int = 4096) -> str:
    return f"""
model_grams AS (SELECT * FROM (SELECT model_id, gram, count(*) AS cnt, row_number() OVER (PARTITION BY model_id ORDER BY count(*) DESC, gram) AS rnk FROM ({_barrier('train', 'model_id')}) GROUP BY model_id, gram) WHERE rnk <= {top}),
own_grams AS (SELECT sid, gram, count(*) AS cnt FROM ({_barrier('strs', 'sid')}) GROUP BY ALL),{slots('SELECT gram FROM model_grams UNION SELECT gram FROM own_grams', slot_count)},
model_slots AS (SELECT model_id, slot, sum(cnt) AS cnt FROM model_grams JOIN slots USING (gram) GROUP BY ALL),
own_slots AS (SELECT sid, slot, sum(cnt) AS cnt FROM own_grams JOIN slots USING (gram) GROUP BY ALL)"""


def hash_scores(slot_count: int = 4096) -> str:
    def standard(name: str, key: str) -> str:
        return f"""
{name}_x AS (SELECT k, {key}, slot, t * ({mapped('(cnt / t)')}) AS x FROM (SELECT *, sum(cnt) OVER (PARTITION BY {key}) AS t FROM {name}_slots), maps),
{name}_m AS (SELECT k, {key}, sum(x) / {slot_count} AS m, sqrt(greatest(sum(x * x) / {slot_count} - pow(sum(x) / {slot_count}, 2), 0)) AS s FROM {name}_x GROUP BY ALL)"""
    return standard("model", "model_id") + "," + standard("own", "sid") + f""",
products AS (SELECT k, sid, model_id, sum(a.x * b.x) AS xy FROM own_x a JOIN model_x b USING (k, slot) GROUP BY ALL),
scores AS (SELECT a.k, a.sid, b.model_id, (coalesce(xy, 0) - {slot_count} * a.m * b.m) / (a.s * b.s) AS score
  FROM own_m a JOIN model_m b USING (k) LEFT JOIN products p ON p.k = a.k AND p.sid = a.sid AND p.model_id = b.model_id WHERE a.s > 0 AND b.s > 0)"""


def ranked(highest: bool, said: str = "regexp_replace(model_id, '[0-9]+$', '')") -> str:
    order = "DESC" if highest else "ASC"
    return f"""
by_language AS (SELECT * FROM (SELECT *, {said} AS said, row_number() OVER (PARTITION BY k, sid, {said} ORDER BY round(score, 9) {order}, model_id) AS q FROM scores) WHERE q = 1),
ranked AS (SELECT *, row_number() OVER (PARTITION BY k, sid ORDER BY round(score, 9) {order}, said, model_id) AS place,
  lead(round(score, 9)) OVER (PARTITION BY k, sid ORDER BY round(score, 9) {order}, said, model_id) AS runner FROM by_language)"""


def identified(highest: bool, digits: int = 6) -> str:
    return f"""
SELECT s.doc_id, s.line_no, s.piece_no, s.language AS truth, r.said AS language, r.model_id, round(r.score, {digits}) AS score, round(abs(r.runner - round(r.score, 9)), {digits}) AS margin,
  CASE WHEN r.said IS NULL THEN 'no_evidence' ELSE 'ok' END AS status FROM strs s LEFT JOIN ranked r ON r.sid = s.sid AND r.place = 1"""


SWEPT = """
SELECT kind, param, count(*) AS n_strings, count(*) FILTER (said IS DISTINCT FROM s.language) AS n_errors, round(100.0 * count(*) FILTER (said IS DISTINCT FROM s.language) / count(*), 6) AS error_pct
FROM strs s CROSS JOIN maps m LEFT JOIN ranked r ON r.sid = s.sid AND r.k = m.k AND r.place = 1 GROUP BY kind, param"""


def with_(*parts: str, then: str) -> str:
    return "WITH " + ",".join(parts) + then


LINEAR = {"window": (5, 5, 3500, "1.0", True), "lenweight": (3, 6, 3500, "n", False)}


def linear(name: str, grid: list[Mapping], size: tuple[int, int] = S.WIDE, split: str = "test", sources: str = "TRUE", top: int | None = None, lo: int | None = None) -> list[str]:
    a, b, most, weight, blanks = LINEAR[name]
    a, b = (lo, lo) if lo else (a, b)
    return [corpus(sources), strings(size, split), train(), byte_model(a, b, top or most, blanks), maps(grid), linear_scores(a, b, weight, blanks), ranked(True)]


def rank(grid: list[Mapping], size: tuple[int, int] = S.WIDE, split: str = "test", sources: str = "TRUE", top: int = 400, **options) -> list[str]:
    return [corpus(sources), strings(size, split), train(), char_model(1, 5, top), maps(grid), rank_scores(1, 5, top, **options), ranked(False)]


def bayes(grid: list[Mapping], size: tuple[int, int] = S.WIDE, split: str = "test", sources: str = "TRUE") -> list[str]:
    return [corpus(sources), strings(size, split), train(S.BAYES_BYTES), char_model(1, 3, None), maps(grid), bayes_scores(1, 3, 5e-6), ranked(True)]


def hashed(grid: list[Mapping], size: tuple[int, int] = S.WIDE, split: str = "test", sources: str = "TRUE") -> list[str]:
    return [corpus(sources), strings(size, split), train(), hash_tables(), maps(grid), hash_scores(), ranked(True)]


FAMILY = {"window": lambda *a, **k: linear("window", *a, **k), "lenweight": lambda *a, **k: linear("lenweight", *a, **k), "rank": rank, "bayes_expected": bayes, "hash": hashed}


def with_maps(parts: list[str], rows: str) -> list[str]:
    """The parts of a query with another table of maps: `rows` selects k, kind and param."""
    return [f"\nmaps AS ({rows})" if part.startswith("\nmaps AS") else part for part in parts]


def _near(kind: str) -> str:
    return "abs(param - 1)" if kind == "gamma" else "param"


def table_sql(name: str, sources: str = "TRUE", fine: dict[str, float] = S.FINE) -> str:
    """The rows of one identifier in the comparison table: coarse grids and finer points on dev, the chosen maps on test."""
    family, grid = FAMILY[name], [*S.GAMMAS[1:], *S.TAUS[1:]]
    best = lambda table, kind: f"(SELECT kind, param FROM {table} WHERE kind = '{kind}' ORDER BY n_errors, {_near(kind)}, param LIMIT 1)"
    near = " UNION ALL ".join(f"SELECT {1000 * i} + j AS k, kind, round(param + j * {step}, 6) AS param FROM {best('coarse', kind)}, unnest(range(-9, 10)) AS u(j) WHERE kind <> 'gamma' OR round(param + j * {step}, 6) > 0"
                            for i, (kind, step) in enumerate(fine.items()))
    last = "SELECT 0 AS k, 'identity' AS kind, CAST(NULL AS DOUBLE) AS param UNION ALL " + " UNION ALL ".join(f"SELECT {i + 1}, kind, param FROM {best('finer', kind)}" for i, kind in enumerate(fine))
    swept = lambda split, rows: f"({with_(*(with_maps(family([], S.SHORT, split, sources), rows) if rows else family(grid, S.SHORT, split, sources)), then=SWEPT)})"
    return f"""WITH coarse AS MATERIALIZED {swept('dev', None)}, finer AS MATERIALIZED {swept('dev', near)}, final AS MATERIALIZED {swept('test', last)}
SELECT '{name}' AS identifier, t.kind AS mapping, b.n_strings, b.error_pct AS base_pct, t.param, t.error_pct AS mapped_pct, round(CASE WHEN b.n_errors <> 0 THEN 100.0 * (t.n_errors - b.n_errors) / b.n_errors END, 6) AS change_pct
FROM final t, final b WHERE t.kind <> 'identity' AND b.kind = 'identity' AND EXISTS (SELECT 1 FROM coarse)"""


def gap_sql(name: str, grid: list[Mapping]) -> str:
    """The tuning gap of one identifier on a grid."""
    def chosen(split: str, out: str) -> str:
        near = "CASE WHEN kind = 'gamma' THEN abs(param - 1) ELSE param END"
        return f"{out} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY kind ORDER BY n_errors, {near}, param) AS q FROM {split}) WHERE q = 1)"
    return f"""WITH d AS MATERIALIZED ({with_(*FAMILY[name](grid, S.SHORT, 'dev'), then=SWEPT)}), t AS MATERIALIZED ({with_(*FAMILY[name](grid, S.SHORT), then=SWEPT)}),
{chosen('d', 'a')}, {chosen('t', 'b')}
SELECT '{name}' AS identifier, a.kind, a.param AS dev_param, b.param AS test_param, x.error_pct AS dev_tuned_pct, b.error_pct AS test_tuned_pct, round(x.error_pct - b.error_pct, 6) AS gap_pct
FROM a JOIN b USING (kind) JOIN t x ON x.kind = a.kind AND x.param = a.param"""
