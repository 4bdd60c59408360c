"""DuckDB SQL that gives the rows of the workloads, written on its own from the definitions (windows over all rows are
fine here: it runs on small tables)."""

from __future__ import annotations

from tufilter.functions.entities import COSINE_KINDS, KINDS, PATTERNS
from tufilter.operators.annotate import DRAW, DRAW_SHARE
from tufilter.operators.features import FeatureConfig, feature_names
from tufilter.operators.langid import STOPWORDS
from tufilter.plans.workloads import MEASURES, PPL_CAP, PRINTED_SLACK, TAU, THRESHOLDS, UNIT_TAU, fixed_model
from tufilter.sources.fixtures import LINES_PER_DOC


def _words(c: str) -> str:
    return f"len(regexp_extract_all(coalesce({c}, ''), '\\S+'))"


def _letters(c: str) -> str:
    return f"regexp_extract_all(lower(coalesce({c}, '')), '\\p{{L}}+')"


def _detect(c: str) -> str:
    """Most function words, ties to the language that sorts first."""
    votes = {lang: f"len(list_filter({_letters(c)}, lambda w: w IN ({', '.join(repr(x) for x in ws)})))" for lang, ws in sorted(STOPWORDS.items())}
    top = f"greatest({', '.join(votes.values())})"
    cases = " ".join(f"WHEN {v} = {top} THEN '{lang}'" for lang, v in votes.items())
    return f"(CASE WHEN {top} = 0 THEN 'und' {cases} END)"


def _length(a: str, b: str, variant: str = "symmetric") -> str:
    if variant == "symmetric":
        return f"coalesce(({a} - {b}) / nullif(sqrt(3.4::DOUBLE * ({a} + {b})), 0), 0)"
    return f"coalesce(({b} - {a}) / nullif(sqrt(6.8::DOUBLE * {a}), 0), 0)"


def _chars(c: str) -> str:
    return f"length(coalesce({c}, ''))::DOUBLE"


def _lines(lang: str) -> str:
    return f"""SELECT k, doc_id, i AS line, parts[i] AS seg FROM (
      SELECT *, unnest(range(1, len(parts) + 1)) AS i FROM (
        SELECT row_number() OVER (ORDER BY doc_id) AS k, doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents WHERE lang = '{lang}'))"""


def _tu_line(src: str = "en", tgt: str = "de") -> str:
    return f"""SELECT s.doc_id * {LINES_PER_DOC} + s.line AS tu_id, s.doc_id AS src_doc, t.doc_id AS tgt_doc, CAST(s.line AS INT) AS line, s.seg AS src, t.seg AS tgt, '{src}' AS src_lang, '{tgt}' AS tgt_lang
    FROM ({_lines(src)}) s JOIN ({_lines(tgt)}) t
      ON t.k = (s.k - 1) % (SELECT count(*) FROM documents WHERE lang = '{tgt}') + 1 AND t.line = s.line"""


def _ruled(units: str, extra: str = "") -> str:
    """Units with counts, score, detected languages where the cheap rules keep them, and the reason of rejection."""
    return f"""SELECT *, coalesce(cheap, CASE WHEN src_det <> 'en' OR tgt_det <> 'de' THEN 'language' END) AS rule_reason FROM (
      SELECT *, CASE WHEN cheap IS NULL THEN {_detect('src')} END AS src_det, CASE WHEN cheap IS NULL THEN {_detect('tgt')} END AS tgt_det FROM (
        SELECT *, CASE WHEN src_words < 10 OR tgt_words < 10 THEN 'words' WHEN length_score NOT BETWEEN -4 AND 4 THEN 'length' END AS cheap FROM (
          SELECT *, {_words('src')} AS src_words, {_words('tgt')} AS tgt_words, {_length(_chars('src'), _chars('tgt'))} AS length_score FROM ({units}))))"""


LEXICON = """SELECT s.r, s.word AS src_word, t.word AS tgt_word FROM ranked s JOIN ranked t ON s.r = t.r AND s.lang = 'en' AND t.lang = 'de'"""
RANKED = f"""SELECT lang, word, row_number() OVER (PARTITION BY lang ORDER BY count(*) DESC, word) AS r
  FROM (SELECT lang, unnest({_letters('text')}) AS word FROM documents WHERE lang IN ('en', 'de')) GROUP BY lang, word"""


def _hash(text: str) -> str:
    return f"CAST('0x' || substr(md5({text}), 1, 8) AS BIGINT)"


#: common tables: lexicon, planted units, the mixed fixture and its scores
LEX = f"ranked AS ({RANKED}), lexicon AS ({LEXICON})"
PLANTED = f"""{LEX}, de AS ({_lines('de')}), tok AS (
  SELECT doc_id, line, seg, unnest(range(1, len(ts) + 1)) AS place, ts FROM (SELECT *, regexp_extract_all(seg, '\\p{{L}}+|\\p{{N}}+|[^\\s\\p{{L}}\\p{{N}}]') AS ts FROM de)
), lev AS (
  SELECT doc_id, line, place - 1 AS place, ts[place] AS token, lower(ts[place]) AS tgt_word, [0, 5, 10, 20, 40][{_hash("'lvl:' || doc_id || ':' || line")} % 5 + 1] AS level,
         regexp_full_match(ts[place], '\\p{{L}}+') AS is_word, {_hash("'tok:' || doc_id || ':' || line || ':' || (place - 1)")} % 100 AS draw,
         {_hash("'rep:' || doc_id || ':' || line || ':' || (place - 1)")} % (SELECT count(*) FROM lexicon) + 1 AS other_r FROM tok
), mapped AS (
  SELECT lev.*, CASE WHEN is_word THEN coalesce(l.src_word, lev.tgt_word) ELSE token END AS clean, o.src_word AS other
  FROM lev LEFT JOIN lexicon l ON l.tgt_word = lev.tgt_word LEFT JOIN lexicon o ON o.r = lev.other_r
), planted AS (
  SELECT m.doc_id, m.line, level, first(d.seg) AS tgt, string_agg(clean, ' ' ORDER BY place) AS clean_src,
         string_agg(CASE WHEN is_word AND draw < level THEN coalesce(other, clean) ELSE clean END, ' ' ORDER BY place) AS src
  FROM mapped m JOIN de d ON d.doc_id = m.doc_id AND d.line = m.line GROUP BY m.doc_id, m.line, level
)"""
UNITS = f"""{PLANTED}, kinds AS (
  SELECT *, {_hash("'knd:' || doc_id || ':' || line")} % 9 AS kind, string_split(src, ' ') AS parts FROM planted
), units AS (
  SELECT (doc_id * {LINES_PER_DOC} + line) * 4 AS tu_id,
         CASE kind WHEN 7 THEN array_to_string(parts[1 : greatest(1, len(parts) // 2)], ' ') WHEN 8 THEN tgt ELSE src END AS src,
         CASE kind WHEN 8 THEN src ELSE tgt END AS tgt, doc_id AS tgt_doc, CAST(kind < 7 AND level <= 10 AS INT) AS gold_label FROM kinds
  UNION ALL SELECT tu_id * 4 + 1, src, tgt, tgt_doc, 0 FROM ({_tu_line()})
  UNION ALL SELECT tu_id * 4 + 2, src, tgt, tgt_doc, 0 FROM ({_tu_line('en', 'fr')})
), sides AS (
  SELECT tu_id, {_letters('src')} AS s, {_letters('tgt')} AS t FROM units
), src_words AS (
  SELECT tu_id, w, count(*) AS n FROM (SELECT tu_id, unnest(s) AS w FROM sides) GROUP BY tu_id, w
), tgt_words AS (
  SELECT tu_id, w, count(*) AS n FROM (SELECT tu_id, unnest(t) AS w FROM sides) GROUP BY tu_id, w
), partners AS (
  SELECT a.tu_id, sum(a.n) AS src_known, sum(b.n) AS tgt_known
  FROM src_words a JOIN lexicon l ON l.src_word = a.w JOIN tgt_words b ON b.tu_id = a.tu_id AND b.w = l.tgt_word GROUP BY a.tu_id
), parts AS (
  SELECT tu_id, len(s) AS n_src, len(t) AS n_tgt, coalesce(src_known, 0) AS src_known, coalesce(tgt_known, 0) AS tgt_known FROM sides LEFT JOIN partners USING (tu_id)
), mix AS (
  SELECT u.*, 'en' AS src_lang, 'de' AS tgt_lang,
    0.7::DOUBLE * coalesce(src_known::DOUBLE / nullif(greatest(n_src, n_tgt), 0), 0)
    + 0.2::DOUBLE * (1 - coalesce(abs(length(src) - length(tgt))::DOUBLE / nullif(greatest(length(src), length(tgt)), 0), 0))
    + 0.1::DOUBLE * CAST(list_sort(regexp_extract_all(src, '[0-9]+')) = list_sort(regexp_extract_all(tgt, '[0-9]+')) AS INT) AS align_score
  FROM units u JOIN parts USING (tu_id)
)"""
PASSED = f"{UNITS}, ruled AS ({_ruled('SELECT * FROM mix')}), passed AS (SELECT * FROM ruled WHERE rule_reason IS NULL)"
DRAWN = f"""{PASSED}, drawn AS (SELECT * EXCLUDE (place, n_passed) FROM (SELECT *, row_number() OVER (ORDER BY md5('42:' || tu_id), tu_id) AS place, count(*) OVER () AS n_passed FROM passed)
  WHERE place <= greatest(1, least({DRAW}, CAST(floor(n_passed * {DRAW_SHARE}) AS BIGINT))))"""


def _entities(c: str, kind: str) -> str:
    pattern, group = PATTERNS[kind]
    quoted = pattern.replace("'", "''").replace('\\"', '"')
    found = f"regexp_extract_all(coalesce({c}, ''), '{quoted}', {group})"
    return f"list_filter({found}, lambda w: regexp_full_match(w, '\\p{{Lu}}{{2,}}'))" if kind == "allcaps" else found


def _presence(c: str, kind: str) -> str:
    return f"CAST(len({_entities(c, kind)}) > 0 AS INT)"


def _cosine(a: str, b: str) -> str:
    """Cosine of two list columns by value counts; 0 if a list is empty."""
    n = lambda bag: f"len(list_filter({bag}, lambda x: x = v))"
    dot = lambda x, y: f"coalesce(list_sum(list_transform(list_distinct({x}), lambda v: {n(x)}::DOUBLE * {n(y)})), 0)"
    return f"coalesce({dot(a, b)} / nullif(sqrt({dot(a, a)} * {dot(b, b)}), 0), 0)"


def _caps(kind: str) -> str:
    n = (lambda c: f"len(list_filter(regexp_extract_all(coalesce({c}, ''), '\\S+'), lambda w: regexp_matches(w, '\\p{{Lu}}')))") if kind == "caps" else (lambda c: f"len({_entities(c, 'allcaps')})")
    return f"coalesce(({n('src')} - {n('tgt')})::DOUBLE / nullif({n('src')} + {n('tgt')}, 0), 0)"


def _bags(kinds: list[str]) -> str:
    return ", ".join(f"{_entities(s, k)} AS {s}_{k}" for k in kinds for s in ("src", "tgt"))


def _cosines(kinds: list[str], digits: int = 6) -> str:
    return ", ".join(f"round({_cosine(f'src_{k}', f'tgt_{k}')}, {digits}) AS cos_{k}" for k in kinds)


#: all features of the groups presence and alignment, unrounded
FEATURES = f"""{PASSED}, bags AS (
  SELECT tu_id, {_bags(COSINE_KINDS)} FROM passed
), cosines AS (
  SELECT tu_id, {', '.join(f"{_cosine(f'src_{k}', f'tgt_{k}')} AS cos_{k}" for k in COSINE_KINDS)} FROM bags
), features AS (
  SELECT passed.tu_id, gold_label, align_score AS align_score, {', '.join(f"{_presence(s, k)} AS {s}_{k}" for k in KINDS for s in ('src', 'tgt'))},
         cosines.* EXCLUDE (tu_id), {_caps('caps')} AS caps_ratio, {_caps('allcaps')} AS allcaps_ratio,
         CAST({_detect('src')} = 'en' AND {_detect('tgt')} = 'de' AS INT) AS lang_match, length_score
  FROM passed JOIN cosines USING (tu_id)
)"""
_MODEL = fixed_model()
_MARGIN = f"({_MODEL.intercept}::DOUBLE" + "".join(f" + ({w})::DOUBLE * {n}" for n, w in zip(_MODEL.names, _MODEL.weights)) + ")"
PROB = f"1 / (1 + exp(-{_MARGIN}))"


def _measures(source: str) -> str:
    return f"""SELECT *, 2 * precision_pos * recall_pos / nullif(precision_pos + recall_pos, 0) AS f1_pos, 2 * precision_neg * recall_neg / nullif(precision_neg + recall_neg, 0) AS f1_neg,
      (recall_pos + recall_neg) / 2 AS balanced_accuracy FROM (
      SELECT *, tp::DOUBLE / nullif(tp + fp, 0) AS precision_pos, tn::DOUBLE / nullif(tn + fn, 0) AS precision_neg, tp::DOUBLE / nullif(tp + fn, 0) AS recall_pos,
        tn::DOUBLE / nullif(tn + fp, 0) AS recall_neg, (tn + fp)::DOUBLE / nullif(tp + fp + tn + fn, 0) AS negative_share FROM ({source}))"""


def _cells(gold: str, pred: str) -> str:
    return ", ".join(f"count(*) FILTER ({gold} = {g} AND {pred} = {p}) AS {n}" for n, g, p in (("tp", 1, 1), ("fp", 0, 1), ("tn", 0, 0), ("fn", 1, 0)))


_ROUNDED = ", ".join(f"round({m}, 6) AS {m}" for m in MEASURES)
CONFUSION = f"SELECT {_cells('gold_label', 'pred')} FROM (SELECT gold_label, CAST(align_score > 0.9 AS INT) AS pred FROM drawn)"


# --- selection: the longest prefix of a global order within the budget ---

TOTAL = f"(SELECT sum({_words('src')}) FROM mix)"


def _select(share: int, policy: str = "not_exceed", source: str = "pool") -> str:
    keep = "total <= budget" if policy == "not_exceed" else "total - words < budget"
    return f"""SELECT * FROM (SELECT *, sum(words) OVER (ORDER BY score DESC, tu_id ROWS UNBOUNDED PRECEDING) AS total, CAST(floor({TOTAL} / {share}) AS BIGINT) AS budget
      FROM {source}) WHERE {keep}"""


POOL = f"{PASSED}, pool AS (SELECT tu_id, round(align_score, 6) AS score, CAST(src_words AS BIGINT) AS words, gold_label FROM passed)"

# --- language model ---

SENTENCES = lambda lang: f"""SELECT doc_id, line, seg AS text FROM (SELECT doc_id, unnest(range(1, len(parts) + 1)) AS line, unnest(parts) AS seg FROM (
    SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS parts FROM documents WHERE lang = '{lang}' AND coalesce(source <> 'src0', true))) WHERE {_detect('seg')} = '{lang}'"""  # noqa: E731


def _bigrams(source: str, keys: str, c: str) -> str:
    tokens = f"regexp_extract_all(lower(coalesce({c}, '')), '\\p{{L}}+|\\p{{N}}+|[^\\s\\p{{L}}\\p{{N}}]')"
    return f"""SELECT {keys}ts[i - 1] AS ctx, ts[i] AS word FROM (SELECT {keys}ts, unnest(range(2, len(ts) + 1)) AS i FROM (SELECT {keys}list_concat(['<s>'], {tokens}, ['</s>']) AS ts FROM ({source})))"""


KN = f"""big AS (SELECT ctx, word, count(*) AS n FROM ({_bigrams(SENTENCES('de'), '', 'text')}) GROUP BY ctx, word),
uni AS (SELECT word, count(*) AS n FROM big GROUP BY word),
g1 AS (SELECT sum(n) AS total, sum(least(0.75::DOUBLE, n)) / sum(n) AS g, 1.0::DOUBLE / (count(*) + 1) AS low FROM uni),
p1 AS (SELECT word, (n - 0.75::DOUBLE) / total + g * low AS p FROM uni, g1),
g2 AS (SELECT ctx, sum(n) AS total, sum(0.75::DOUBLE) / sum(n) AS g FROM big GROUP BY ctx),
p2 AS (SELECT big.ctx, big.word, (n - 0.75::DOUBLE) / total + g * p1.p AS p FROM big JOIN g2 USING (ctx) JOIN p1 USING (word))"""

TOKENS = "regexp_extract_all(lower(coalesce({c}, '')), '\\p{{L}}+|\\p{{N}}+|[^\\s\\p{{L}}\\p{{N}}]')"


def _ngrams(source: str, keys: str, c: str, order: int) -> str:
    """Each predicted token with the order - 1 tokens before it, joined by a control character."""
    pad = max(order - 1, 1)
    marks = ", ".join(["'<s>'"] * pad)
    return f"""SELECT {keys}array_to_string(ts[i - {order - 1} : i - 1], chr(1)) AS ctx, ts[i] AS word FROM (SELECT {keys}ts, unnest(range({pad + 1}, len(ts) + 1)) AS i FROM (
      SELECT {keys}list_concat([{marks}], {TOKENS.format(c=c)}, ['</s>']) AS ts FROM ({source})))"""


def _last(ctx: str, n: int) -> str:
    return "''" if n == 0 else f"array_to_string(string_split({ctx}, chr(1))[-{n}:], chr(1))"


def _kneser_ney(source: str, order: int, modified: bool, tag: str) -> str:
    """Tables <tag>p1..K, <tag>g1..K and <tag>low of an interpolated model."""
    out = [f"{tag}c{order} AS (SELECT ctx, word, count(*) AS n FROM ({_ngrams(source, '', 'text', order)}) GROUP BY ctx, word)"]
    for n in range(order - 1, 0, -1):
        out.append(f"{tag}c{n} AS (SELECT {_last('ctx', n - 1)} AS ctx, word, count(*) AS n FROM {tag}c{n + 1} GROUP BY 1, 2)")
    out.append(f"{tag}low AS (SELECT 1.0::DOUBLE / (count(*) + 1) AS low FROM {tag}c1)")
    for n in range(1, order + 1):
        if modified:
            part = lambda a, b: f"coalesce({b}::DOUBLE / nullif({a}, 0), 0)"
            out.append(f"""{tag}d{n} AS (SELECT least(greatest(1 - 2 * y * {part('n1', 'n2')}, 0), 1) AS d1, least(greatest(2 - 3 * y * {part('n2', 'n3')}, 0), 2) AS d2, least(greatest(3 - 4 * y * {part('n3', 'n4')}, 0), 3) AS d3
              FROM (SELECT *, coalesce(n1::DOUBLE / nullif(n1 + 2 * n2, 0), 0.5) AS y FROM (SELECT {', '.join(f'count(*) FILTER (n = {k}) AS n{k}' for k in (1, 2, 3, 4))} FROM {tag}c{n})))""")
        else:
            out.append(f"{tag}d{n} AS (SELECT 0.75::DOUBLE AS d1, 0.75::DOUBLE AS d2, 0.75::DOUBLE AS d3)")
        out.append(f"{tag}h{n} AS (SELECT ctx, word, n, least(CASE n WHEN 1 THEN d1 WHEN 2 THEN d2 ELSE d3 END, n::DOUBLE) AS d FROM {tag}c{n}, {tag}d{n})")
        out.append(f"{tag}g{n} AS (SELECT ctx, sum(n) AS total, sum(d) / sum(n) AS g FROM {tag}h{n} GROUP BY ctx)")
        below = f"JOIN {tag}p{n - 1} q ON q.word = h.word AND q.ctx = {_last('h.ctx', n - 2)}" if n > 1 else f"CROSS JOIN {tag}low"
        out.append(f"{tag}p{n} AS (SELECT h.ctx, h.word, (n - d) / total + g * {'q.p' if n > 1 else 'low'} AS p FROM {tag}h{n} h JOIN {tag}g{n} g ON g.ctx = h.ctx {below})")
    return ", ".join(out)


def _scored(rows: str, order: int, tag: str, levels: list[int] | None = None) -> str:
    """(ctx, word, p) of the distinct n-grams of ``rows`` under a model's tables."""
    p, joins = f"(SELECT low FROM {tag}low)", ""
    for n in levels or range(1, order + 1):
        short = _last("t.ctx", n - 1)
        joins += f" LEFT JOIN {tag}p{n} a{n} ON a{n}.word = t.word AND a{n}.ctx = {short} LEFT JOIN {tag}g{n} b{n} ON b{n}.ctx = {short}"
        p = f"coalesce(a{n}.p, coalesce(b{n}.g, 1) * {p})"
    return f"SELECT t.ctx, t.word, {p} AS p FROM (SELECT DISTINCT ctx, word FROM {rows}) t{joins}"


def _log_ppl(side: str, lang: str, units: str = "passed") -> str:
    """Tables <side>ppl (tu_id, log_ppl) under the trigram model of a language."""
    tag = f"{side}_"
    return f"""{_kneser_ney(SENTENCES(lang), 3, True, tag)}, {tag}rows AS ({_ngrams(f'SELECT tu_id, {side} FROM {units}', 'tu_id, ', side, 3)}), {tag}found AS ({_scored(f'{tag}rows', 3, tag)}),
      {tag}ppl AS (SELECT tu_id, -sum(log10(p)) / count(*) * ln(10) AS log_ppl FROM {tag}rows JOIN {tag}found USING (ctx, word) GROUP BY tu_id)"""


_ADDK = f"""ac AS (SELECT ctx, word, count(*) AS n FROM ({_ngrams(SENTENCES('de'), '', 'text', 2)}) GROUP BY ctx, word), av AS (SELECT count(DISTINCT word) + 1 AS v FROM ac),
  att AS (SELECT ctx, sum(n) AS total FROM ac GROUP BY ctx), alow AS (SELECT 1.0::DOUBLE / v AS low FROM av),
  ap2 AS (SELECT ac.ctx, word, (n + 0.1::DOUBLE) / (total + 0.1::DOUBLE * v) AS p FROM ac JOIN att USING (ctx), av), ag2 AS (SELECT ctx, 0.1::DOUBLE * v / (total + 0.1::DOUBLE * v) AS g FROM att, av),
  sc1 AS (SELECT '' AS ctx, word, sum(n) AS n FROM ac GROUP BY word), slow AS (SELECT 1.0::DOUBLE / (count(*) + 1) AS low FROM sc1),
  sp1 AS (SELECT ctx, word, n::DOUBLE / sum(n) OVER () AS p FROM sc1), sg1 AS (SELECT '' AS ctx, 0.4::DOUBLE AS g), sp2 AS (SELECT ctx, word, n::DOUBLE / total AS p FROM ac JOIN att USING (ctx)), sg2 AS (SELECT ctx, 0.4::DOUBLE AS g FROM att)"""
_ESTIMATORS = {"add_k": ("a", [2]), "kneser_ney": ("k", [1, 2]), "kneser_ney_modified": ("m", [1, 2]), "stupid_backoff": ("s", [1, 2])}
PERPLEXITIES = f"""WITH {_ADDK}, {_kneser_ney(SENTENCES('de'), 2, False, 'k')}, {_kneser_ney(SENTENCES('de'), 2, True, 'm')}, toks AS ({_ngrams(SENTENCES('de'), '', 'text', 2)}), """ + ", ".join(
    f"{tag}_found AS ({_scored('toks', 2, tag, levels)})" for tag, levels in _ESTIMATORS.values()
) + " " + " UNION ALL ".join(f"SELECT '{name}' AS model, count(*) AS n_tokens, round(pow(10, -sum(log10(p)) / count(*)), 4) AS ppl FROM toks JOIN {tag}_found USING (ctx, word)" for name, (tag, _) in _ESTIMATORS.items())

LEARNED = f"""WITH {UNITS}, close AS (SELECT tu_id, {_letters('src')} AS s, {_letters('tgt')} AS t FROM mix WHERE abs({_length(_chars('src'), _chars('tgt'))}) <= 1),
  sw AS (SELECT DISTINCT tu_id, unnest(s) AS src_word FROM close), tw AS (SELECT DISTINCT tu_id, unnest(t) AS tgt_word FROM close),
  pairs AS (SELECT src_word, tgt_word, count(*) AS n FROM sw JOIN tw USING (tu_id) GROUP BY 1, 2 HAVING count(*) >= 3), rated AS (SELECT *, round(n / sqrt(sum(n) OVER (PARTITION BY tgt_word)), 9) AS dice FROM pairs)
  SELECT src_word, tgt_word, n FROM (SELECT *, row_number() OVER (PARTITION BY src_word ORDER BY dice DESC, n DESC, tgt_word DESC) AS place FROM rated) WHERE place = 1"""

VECTORS = f"""{PASSED}, slots AS (SELECT tu_id, slot, count(*) AS n FROM (SELECT tu_id, {_hash('w')} % 256 AS slot FROM (SELECT tu_id, unnest({_letters("src || ' ' || tgt")}) AS w FROM passed)) GROUP BY tu_id, slot),
  norms AS (SELECT tu_id, sum(n * n) AS q FROM slots GROUP BY tu_id)"""

_METHODS = {
    "align_score": "align_score", "length_score": f"-abs({_length(_chars('src'), _chars('tgt'))})", "random_all": f"{_hash(chr(39) + 'rnd7:' + chr(39) + ' || tu_id')}::DOUBLE / 4294967296",
    "random_passed": f"CASE WHEN rule_reason IS NULL THEN {_hash(chr(39) + 'rnd7:' + chr(39) + ' || tu_id')}::DOUBLE / 4294967296 ELSE -100 END",
    "rules_only": f"CASE WHEN rule_reason IS NULL THEN {_hash(chr(39) + 'rnd42:' + chr(39) + ' || tu_id')}::DOUBLE / 4294967296 ELSE -100 END",
    "rules_align": "CASE WHEN rule_reason IS NULL THEN align_score ELSE -100 END",
}

_GRAMS = lambda keys, source: f"""SELECT {keys}, gram, count(*) AS n FROM (
    SELECT {keys}, unnest(list_concat({', '.join(f"list_transform(range(1, greatest(length(w) - {n} + 1, 1) + 1), lambda i: substr(w, CAST(i AS INT), {n}))" for n in (1, 2, 3))})) AS gram
    FROM (SELECT {keys}, ' ' || unnest({_letters('text')}) || ' ' AS w FROM {source})) GROUP BY {keys}, gram"""  # noqa: E731


NGRAM_LANGUAGES = f"""WITH t AS ({_GRAMS('lang', "(SELECT * FROM documents WHERE doc_id % 10 <> 0 AND lang IS NOT NULL)")}), v AS (SELECT count(DISTINCT gram) AS v FROM t),
          fl AS (SELECT lang, sum(n) + 0.5 * (SELECT v FROM v) AS f FROM t GROUP BY lang),
          d AS ({_GRAMS('doc_id', 'documents')}), k AS (SELECT doc_id, gram, n FROM d WHERE gram IN (SELECT gram FROM t)),
          s AS (SELECT doc_id, fl.lang, round(sum(k.n * ln((coalesce(t.n, 0) + 0.5) / f)), 6) AS s FROM k CROSS JOIN fl LEFT JOIN t ON t.lang = fl.lang AND t.gram = k.gram GROUP BY doc_id, fl.lang),
          b AS (SELECT doc_id, arg_min(lang, (-s, lang)) AS lang_pred FROM s GROUP BY doc_id)
          SELECT documents.doc_id, documents.doc_id % 10 = 0 AS held_out, coalesce(lang_pred, 'und') AS lang_pred FROM documents LEFT JOIN b USING (doc_id)"""


def _ones(c: str) -> str:
    """Words of capital letters, of one letter on."""
    return f"len(list_filter({_entities_raw(c, 'allcaps')}, lambda w: regexp_full_match(w, '\\p{{Lu}}{{1,}}')))"


def _entities_raw(c: str, kind: str) -> str:
    pattern, group = PATTERNS[kind]
    quoted = pattern.replace("'", "''").replace('\\"', '"')
    return f"regexp_extract_all(coalesce({c}, ''), '{quoted}', {group})"


def _names(c: str) -> str:
    return f"list_distinct(regexp_extract_all(coalesce({c}, ''), '\\p{{Lu}}[\\p{{L}}\\p{{N}}]+'))"


def _five(w: str) -> str:
    return f"array_to_string({w}[i : i + 4], ' ')"


def _bleu() -> str:
    out = []
    for n in range(1, 5):
        gram = lambda c: f"list_transform(range(1, len({c}) - {n - 1} + 1), lambda i: array_to_string({c}[i : i + {n - 1}], ' '))"  # noqa: E731, B023
        out.append(f"hg{n} AS (SELECT doc_id, line, level, g, count(*) AS n FROM (SELECT doc_id, line, level, unnest({gram('h')}) AS g FROM tokd) GROUP BY ALL)")
        out.append(f"rg{n} AS (SELECT doc_id, line, g, count(*) AS n FROM (SELECT doc_id, line, unnest({gram('r')}) AS g FROM tokd) GROUP BY ALL)")
        out.append(f"s{n} AS (SELECT level, sum(least(h.n, coalesce(r.n, 0))) AS m, sum(h.n) AS t FROM hg{n} h LEFT JOIN rg{n} r USING (doc_id, line, g) GROUP BY level)")
    tokens = lambda c: f"regexp_extract_all(lower({c}), '\\p{{L}}+|\\p{{N}}+|[^\\s\\p{{L}}\\p{{N}}]')"
    mean = " + ".join(f"ln(s{n}.m / s{n}.t)" for n in range(1, 5))
    joins = " ".join(f"JOIN s{n} USING (level)" for n in range(1, 5))
    return f"""WITH {PLANTED}, tokd AS (SELECT doc_id, line, level, {tokens('src')} AS h, {tokens('clean_src')} AS r FROM planted), {', '.join(out)},
      lens AS (SELECT level, CAST(sum(len(h)) AS BIGINT) AS hyp_len, CAST(sum(len(r)) AS BIGINT) AS ref_len FROM tokd GROUP BY level)
    SELECT level, hyp_len, ref_len, round((CASE WHEN hyp_len >= ref_len THEN 1 ELSE exp(1 - ref_len / hyp_len) END) * exp(({mean}) / 4), 6) AS bleu FROM lens {joins}"""


def workload_oracles() -> dict[str, str]:
    line = _tu_line()
    scores = lambda units: f"SELECT tu_id, round({_length(_chars('src'), _chars('tgt'))}, 6) AS symmetric, round({_length(_chars('src'), _chars('tgt'), 'classic')}, 6) AS classic, round({_length(_words('src') + '::DOUBLE', _words('tgt') + '::DOUBLE')}, 6) AS symmetric_words FROM ({units})"
    doc = """SELECT s.doc_id AS tu_id, s.text AS src, t.text AS tgt FROM (SELECT row_number() OVER (ORDER BY doc_id) AS k, doc_id, text FROM documents WHERE lang = 'en') s
      JOIN (SELECT row_number() OVER (ORDER BY doc_id) AS k, text FROM documents WHERE lang = 'de') t USING (k)"""
    conv = f"""SELECT conv_id * {LINES_PER_DOC} + turn AS tu_id, text AS src, nt AS tgt FROM (SELECT *, lead(role) OVER w AS nr, lead(text) OVER w AS nt FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn))
      WHERE role = 'user' AND nr = 'assistant'"""
    page = """SELECT s.page_id AS tu_id, s.t AS src, p.t AS tgt FROM (SELECT page_id, coalesce(url, '') || ' ' || coalesce(html, '') AS t FROM pages) s
      JOIN (SELECT page_id, coalesce(url, '') || ' ' || coalesce(html, '') AS t FROM pages) p ON p.page_id = s.page_id + 1"""
    stage = lambda name, out: f"SELECT '{name}' AS stage, count(*) AS units, CAST(coalesce(sum(src_words), 0) AS BIGINT) AS src_words, CAST(coalesce(sum(tgt_words), 0) AS BIGINT) AS tgt_words FROM r WHERE NOT coalesce(rule_reason IN ({out}), false)"
    names = feature_names()
    confused = ", ".join(f"count(*) FILTER (pred = '{x}') AS {x}" for x in [*sorted(STOPWORDS), "und"])
    keep = {"all": "w AND l AND g", "without words": "l AND g", "without length": "w AND g", "without language": "w AND l"}
    sql = {
        "tu_line_build": f"SELECT tu_id, src_doc, tgt_doc, line, length(src) AS src_len, length(tgt) AS tgt_len, md5(src || '|' || tgt) AS digest FROM ({line})",
        "rule_funnel": f"WITH r AS ({_ruled(line)}) " + " UNION ALL ".join([stage("0 all", "''"), stage("1 words", "'words'"), stage("2 length", "'words', 'length'"), stage("3 language", "'words', 'length', 'language'")]),
        "rule_scores": f"SELECT tu_id, src_words, tgt_words, round(length_score, 6) AS length_score, rule_reason, CASE WHEN rule_reason IS NOT NULL THEN -100.0::DOUBLE END AS score FROM ({_ruled(line)})",
        "rule_reason_rollup": f"SELECT reason, tgt_det, count(*) AS units, CAST(sum(src_words) AS BIGINT) AS src_words, CAST(grouping(reason, tgt_det) AS BIGINT) AS level FROM (SELECT coalesce(rule_reason, 'kept') AS reason, coalesce(tgt_det, '-') AS tgt_det, src_words FROM ({_ruled(line)})) GROUP BY ROLLUP (reason, tgt_det)",
        "rule_ablation": f"WITH u AS (SELECT {_words('src')} >= 10 AND {_words('tgt')} >= 10 AS w, {_length(_chars('src'), _chars('tgt'))} BETWEEN -4 AND 4 AS l, {_detect('src')} = 'en' AND {_detect('tgt')} = 'de' AS g FROM ({line})) " + " UNION ALL ".join(f"SELECT '{n}' AS rules, count(*) FILTER ({c}) AS kept FROM u" for n, c in keep.items()),
        "length_scores_line": scores(line), "length_scores_doc": scores(doc), "length_scores_conv": scores(conv),
        "langid_stopwords": f"SELECT doc_id, {_detect('text')} AS lang_pred FROM documents",
        "langid_confusion": f"SELECT lang AS truth, {confused} FROM (SELECT lang, {_detect('text')} AS pred FROM documents) GROUP BY lang",
        "langid_ngram": NGRAM_LANGUAGES,
        "entity_presence_docs": f"SELECT doc_id, {', '.join(f'{_presence(chr(116) + chr(101) + chr(120) + chr(116), k)} AS has_{k}' for k in KINDS)} FROM documents",
        "entity_presence_pages": f"SELECT page_id, {', '.join(f'{_presence(chr(116), k)} AS has_{k}' for k in ('tag', 'url', 'email', 'number'))}, len({_entities('t', 'tag')}) AS n_tags FROM (SELECT page_id, concat_ws(' ', url, html) AS t FROM pages)",
        "entity_cosine_lines": f"SELECT tu_id, {_cosines(COSINE_KINDS)} FROM (SELECT tu_id, {_bags(COSINE_KINDS)} FROM ({line}))",
        "entity_cosine_pages": f"SELECT tu_id, {_cosines(['tag', 'url', 'email', 'number'])} FROM (SELECT tu_id, {_bags(['tag', 'url', 'email', 'number'])} FROM ({page}))",
        "caps_ratios": f"SELECT tu_id, round({_caps('caps')}, 6) AS caps_ratio, round({_caps('allcaps')}, 6) AS allcaps_ratio FROM ({line})",
        "rank_lexicon": f"WITH {LEX} SELECT r, src_word, tgt_word FROM lexicon",
        "planted_units": f"WITH {PLANTED} SELECT doc_id, CAST(line AS INT) AS line, level, clean_src, src FROM planted",
        "surrogate_align_scores": f"WITH {UNITS} SELECT tu_id, gold_label, round(align_score, 6) AS align_score FROM mix",
        "lm_corpus_stats": " UNION ALL ".join(f"SELECT '{x}' AS lang, count(*) AS sentences, CAST(coalesce(sum({_words('text')}), 0) AS BIGINT) AS words FROM ({SENTENCES(x)})" for x in ("en", "de")),
        "ngram_counts": f"WITH {KN} SELECT ctx, word, n FROM big",
        "kn_bigram_model": f"WITH {KN} SELECT ctx, word, round(p, 9) AS p FROM p2",
        "perplexity_lines": f"""WITH {KN}, g AS (SELECT tu_id, ctx, word FROM ({_bigrams(line, 'tu_id, ', 'tgt')}))
          SELECT tu_id, count(*) AS n_tokens, round(sum(log10(coalesce(p2.p, coalesce(g2.g, 1) * coalesce(p1.p, (SELECT g * low FROM g1))))), 4) AS log10_prob
          FROM g LEFT JOIN p2 ON p2.ctx = g.ctx AND p2.word = g.word LEFT JOIN g2 ON g2.ctx = g.ctx LEFT JOIN p1 ON p1.word = g.word GROUP BY tu_id""",
        "training_draw": f"WITH {DRAWN} SELECT tu_id FROM drawn",
        "auto_labels": f"WITH {DRAWN} SELECT tu_id, gold_label, CAST(align_score > 0.9 AS INT) AS auto_label FROM drawn",
        "feature_matrix": f"WITH {FEATURES} SELECT tu_id, {', '.join(f'round(CAST({n} AS DOUBLE), 6) AS {n}' for n in names)} FROM features",
        "lr_score_fixed": f"WITH {FEATURES} SELECT tu_id, round({PROB}, 6) AS prob FROM features",
        "lr_gradient_fixed": f"""WITH {FEATURES}, s AS (SELECT *, {_MARGIN} AS z, {PROB} AS p, CAST(align_score > 0.9 AS INT) AS y FROM features)
          SELECT 'loss' AS part, round(avg(greatest(z, 0) - z * y + ln(1 + exp(-abs(z)))) + {0.01 / 2 * sum(w * w for w in _MODEL.weights)!r}::DOUBLE, 6) AS value FROM s
          UNION ALL SELECT 'd (intercept)', round(avg(p - y), 6) FROM s """ + " ".join(f"UNION ALL SELECT 'd {n}', round(avg((p - y) * {n}) + ({0.01 * w!r})::DOUBLE, 6) FROM s" for n, w in zip(_MODEL.names, _MODEL.weights)),
        "annotator_confusion": f"WITH {DRAWN} {CONFUSION}",
        "annotator_class_share": f"WITH {DRAWN}, l AS (SELECT gold_label, CAST(align_score > 0.9 AS INT) AS auto_label FROM drawn) SELECT 'gold_label' AS label, gold_label AS value, count(*) AS n FROM l GROUP BY 2 UNION ALL SELECT 'auto_label', auto_label, count(*) FROM l GROUP BY 2",
        "annotator_measures": f"WITH {DRAWN} SELECT {_ROUNDED} FROM ({_measures(CONFUSION)})",
        "annotator_sweep": f"""WITH {DRAWN}, t AS (SELECT unnest({THRESHOLDS!r}::DOUBLE[]) AS threshold), c AS (
          SELECT threshold, {_cells('gold_label', 'pred')} FROM (SELECT threshold, gold_label, CAST(align_score > threshold AS INT) AS pred FROM drawn CROSS JOIN t) GROUP BY threshold)
          SELECT threshold, tp, fp, tn, fn, round(f1_pos, 6) AS f1_pos, round(f1_neg, 6) AS f1_neg, round(balanced_accuracy, 6) AS balanced_accuracy FROM ({_measures('SELECT * FROM c')})""",
        "doc_gold_measures": f"""WITH j AS (SELECT quality AS gold, CAST(len(list_distinct({_letters('text')}))::DOUBLE / greatest(len({_letters('text')}), 1) > 0.3 AS INT) AS pred
          FROM documents JOIN labels USING (doc_id) WHERE lang IN ('en', 'de')) SELECT tp, fp, tn, fn, {_ROUNDED} FROM ({_measures(f"SELECT {_cells('gold', 'pred')} FROM j")})""",
        "published_measures_check": f"""WITH j AS (SELECT quality AS gold, CAST(len(list_distinct({_letters('text')}))::DOUBLE / greatest(len({_letters('text')}), 1) > 0.3 AS INT) AS pred
          FROM documents JOIN labels USING (doc_id) WHERE lang IN ('en', 'de')), m AS ({_measures(f"SELECT {_cells('gold', 'pred')} FROM j")}),
          d AS (SELECT {', '.join(f'round({c}, 2) AS {c}' for c in ('precision_pos', 'precision_neg', 'recall_pos', 'recall_neg', 'f1_pos', 'f1_neg', 'balanced_accuracy'))} FROM m),
          o AS (SELECT 'f1 negative' AS measure, 2 * precision_neg * recall_neg / nullif(precision_neg + recall_neg, 0) AS own, f1_neg AS printed FROM d
            UNION ALL SELECT 'f1 positive', 2 * precision_pos * recall_pos / nullif(precision_pos + recall_pos, 0), f1_pos FROM d
            UNION ALL SELECT 'balanced accuracy', (recall_pos + recall_neg) / 2, balanced_accuracy FROM d)
          SELECT measure, round(own, 3) AS computed, printed, abs(own - printed) < {PRINTED_SLACK}::DOUBLE AS agrees FROM o""",
        "rerank_scores": f"""WITH {FEATURES}, q AS (SELECT tu_id, {PROB} AS prob FROM features), u AS (SELECT q.*, src, tgt FROM q JOIN passed USING (tu_id)),
          a AS (SELECT *, CASE WHEN NOT regexp_matches(src, '\\p{{L}}') OR NOT regexp_matches(tgt, '\\p{{L}}') OR src = tgt THEN 0 ELSE prob END AS s0,
            list_sort(regexp_extract_all(src, '[0-9]+')) <> list_sort(regexp_extract_all(tgt, '[0-9]+')) AS nums,
            coalesce(greatest(length(src), length(tgt))::DOUBLE / nullif(least(length(src), length(tgt)), 0), 1e9) > 2 AS long FROM u)
          SELECT tu_id, round(prob, 6) AS prob, round(s0 * CASE WHEN nums THEN 0.5::DOUBLE ELSE 1 END * CASE WHEN long THEN 0.7::DOUBLE ELSE 1 END, 6) AS rank_score FROM a""",
        "select_small": f"WITH {POOL} SELECT tu_id, score, words FROM ({_select(100)})",
        "select_large": f"WITH {POOL} SELECT tu_id, score, words FROM ({_select(10)})",
        "select_cross": f"WITH {POOL} SELECT tu_id, score, words FROM ({_select(100, 'cross')})",
        "subset_nesting": f"""WITH {POOL}, a AS ({_select(100)}), b AS ({_select(10)})
          SELECT CAST((SELECT count(*) FROM a) AS BIGINT) AS in_small, CAST((SELECT count(*) FROM b) AS BIGINT) AS in_large, (SELECT count(*) FROM a WHERE tu_id NOT IN (SELECT tu_id FROM b)) AS only_small,
          CAST((SELECT coalesce(sum(words), 0) FROM a) AS BIGINT) AS words_small, CAST((SELECT coalesce(sum(words), 0) FROM b) AS BIGINT) AS words_large""",
        "diversity_pairs_exact": f"SELECT x.vec_id AS a, y.vec_id AS b, round(list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]), 5) AS cosine FROM embeddings x JOIN embeddings y ON x.vec_id < y.vec_id WHERE list_cosine_similarity(x.embedding::DOUBLE[], y.embedding::DOUBLE[]) > {TAU}",
        "deduped_units": f"WITH {UNITS} SELECT min(tu_id) AS tu_id FROM mix GROUP BY trim(regexp_replace(lower(src), '\\s+', ' ', 'g')), trim(regexp_replace(lower(tgt), '\\s+', ' ', 'g'))",
        "known_passage_share": f"""WITH g AS (SELECT 0 AS b, doc_id AS id, lang, w FROM (SELECT doc_id, lang, {_letters('text')} AS w FROM documents)), k AS (
            SELECT DISTINCT array_to_string(w[i : i + 7], ' ') AS gram FROM (SELECT w, unnest(range(1, len(w) - 6)) AS i FROM (SELECT {_letters('text')} AS w FROM benchmark))), h AS (
            SELECT DISTINCT id FROM (SELECT id, array_to_string(w[i : i + 7], ' ') AS gram FROM (SELECT id, w, unnest(range(1, len(w) - 6)) AS i FROM g)) WHERE gram IN (SELECT gram FROM k))
          SELECT lang, count(*) AS docs, count(h.id) AS with_passage FROM g LEFT JOIN h USING (id) GROUP BY lang""",
        "one_sided_units": f"WITH {UNITS} SELECT gold_label, count(*) AS units, count(*) FILTER (n_src - src_known >= 5 AND n_tgt - tgt_known < 5) AS more_in_source, count(*) FILTER (n_tgt - tgt_known >= 5 AND n_src - src_known < 5) AS more_in_target FROM parts JOIN units USING (tu_id) GROUP BY gold_label",
        "baseline_rankings": f"WITH {UNITS}, ruled AS ({_ruled('SELECT * FROM mix')}), x AS (" + " UNION ALL ".join(f"SELECT '{m}' AS method, CAST({c} AS DOUBLE) AS s FROM ruled" for m, c in _METHODS.items()) + ") SELECT method, count(*) AS units, count(*) FILTER (s > -100) AS ranked, round(avg(s) FILTER (s > -100), 5) AS mean_score FROM x GROUP BY method",
        "baseline_purity": f"WITH {UNITS}, ruled AS MATERIALIZED ({_ruled('SELECT * FROM mix')}), x AS (" + " UNION ALL ".join(f"SELECT '{m}' AS method, tu_id, gold_label, CAST(src_words AS BIGINT) AS words, round(CAST({c} AS DOUBLE), 6) AS score FROM ruled" for m, c in _METHODS.items()) + f""")
          , y AS (SELECT *, sum(words) OVER (PARTITION BY method ORDER BY score DESC, tu_id ROWS UNBOUNDED PRECEDING) AS total FROM x WHERE score > -100)
          SELECT method, count(*) AS units, count(*) FILTER (gold_label = 1) AS good, round(avg(gold_label), 6) AS purity FROM y WHERE total <= CAST(floor({TOTAL} / 10) AS BIGINT) GROUP BY method""",
        "subset_diversity": f"""WITH {POOL}, b AS ({_select(10)}), g AS (SELECT array_to_string(w[i : i + 1], ' ') AS g FROM (SELECT w, unnest(range(1, len(w))) AS i FROM (SELECT {_letters('tgt')} AS w FROM mix JOIN b USING (tu_id))))
          SELECT count(DISTINCT g) AS kinds, count(*) AS total, round(count(DISTINCT g)::DOUBLE / nullif(count(*), 0), 6) AS ratio FROM g""",
        "bleu_by_noise": _bleu(),
        "source_report": f"SELECT source, lang, count(*) AS docs, CAST(sum(kept) AS BIGINT) AS kept, CAST(sum(words) AS BIGINT) AS words, CAST(grouping(source, lang) AS BIGINT) AS level FROM (SELECT source, lang, {_words('text')} AS words, CAST({_words('text')} >= 10 AND {_detect('text')} = coalesce(lang, '') AS INT) AS kept FROM documents) GROUP BY CUBE (source, lang)",
        "length_score_histogram": f"SELECT CAST(floor(least(greatest(round({_length(_chars('src'), _chars('tgt'))}, 6), -20), 20)) AS BIGINT) AS bin, count(*) AS units FROM ({line}) GROUP BY 1",
        "best_units_per_document": f"WITH {UNITS}, r AS (SELECT tgt_doc, tu_id, round(align_score, 6) AS score, CAST(row_number() OVER (PARTITION BY tgt_doc ORDER BY round(align_score, 6) DESC, tu_id) AS INT) AS rank FROM mix) SELECT tgt_doc, rank, tu_id, score FROM r WHERE rank <= 2",
        "stream_rule_scores": f"SELECT doc_id, {_words('text')} AS words, CASE WHEN NOT coalesce({_words('text')} >= 10 AND {_detect('text')} = lang, false) THEN -100.0::DOUBLE END AS score FROM documents",
        "stream_windowed_acceptance": "SELECT date_trunc('hour', ts) AS window_start, count(*) AS units, count(*) FILTER (event_type <> 'error') AS accepted FROM events GROUP BY 1",
        "kn_modified_trigram_model": f"WITH {_kneser_ney(SENTENCES('de'), 3, True, 't')} SELECT ctx, word, round(p, 9) AS p FROM tp3",
        "perplexity_baselines": PERPLEXITIES,
        "learned_lexicon": LEARNED,
        "feature_matrix_full": f"""WITH {FEATURES}, {_log_ppl('src', 'en')}, {_log_ppl('tgt', 'de')}
          SELECT features.tu_id, {', '.join(f'round(CAST({n} AS DOUBLE), 6) AS {n}' for n in names)}, round(src_ppl.log_ppl, 6) AS log_ppl_src, round(tgt_ppl.log_ppl, 6) AS log_ppl_tgt
          FROM features JOIN src_ppl USING (tu_id) JOIN tgt_ppl USING (tu_id)""",
        "unit_vectors": f"WITH {VECTORS} SELECT tu_id, CAST(sum(n) AS BIGINT) AS words, CAST(count(*) AS INT) AS slots, CAST(sum(n * n) AS BIGINT) AS squares, CAST(sum(n * slot) AS BIGINT) AS placed FROM slots GROUP BY tu_id",
        "unit_close_pairs": f"""WITH {VECTORS}, dots AS (SELECT x.tu_id AS a, y.tu_id AS b, sum(x.n * y.n) AS d FROM slots x JOIN slots y ON x.slot = y.slot AND x.tu_id < y.tu_id GROUP BY 1, 2)
          SELECT a, b, round(d / sqrt(p.q::DOUBLE * r.q), 5) AS cosine FROM dots JOIN norms p ON p.tu_id = a JOIN norms r ON r.tu_id = b WHERE d / sqrt(p.q::DOUBLE * r.q) > {UNIT_TAU}""",
        "entity_variants": f"""SELECT tu_id, {', '.join(f"greatest({_presence('src', k)}, {_presence('tgt', k)}) AS has_{k}" for k in KINDS)}, {', '.join(
            f"round(CASE WHEN len(a_{k}) = 0 AND len(b_{k}) = 0 THEN 1 ELSE coalesce(len(list_intersect(a_{k}, b_{k})) / nullif(sqrt(len(a_{k})::DOUBLE * len(b_{k})), 0), 0) END, 6) AS cos_{k}" for k in ('punct', 'number'))},
          round(coalesce(abs({_ones('src')} - {_ones('tgt')})::DOUBLE / nullif({_ones('src')} + {_ones('tgt')}, 0), 0), 6) AS allcaps_ratio, CAST(len(list_intersect({_names('src')}, {_names('tgt')})) AS INT) AS shared_names
          FROM (SELECT tu_id, src, tgt, {', '.join(f"list_distinct({_entities(c, k)}) AS {n}_{k}" for k in ('punct', 'number') for n, c in (('a', 'src'), ('b', 'tgt')))} FROM ({line}))""",
        "rerank_scores_all": f"""WITH {FEATURES}, {_log_ppl('src', 'en')}, {_log_ppl('tgt', 'de')}, q AS (SELECT tu_id, {PROB} AS prob FROM features), known AS (SELECT DISTINCT {_five('w')} AS gram FROM (SELECT w, unnest(range(1, len(w) - 3)) AS i FROM (SELECT {_letters('text')} AS w FROM benchmark))),
          held AS (SELECT DISTINCT tu_id FROM (SELECT tu_id, {_five('w')} AS gram FROM (SELECT tu_id, w, unnest(range(1, len(w) - 3)) AS i FROM (SELECT tu_id, {_letters('src')} AS w FROM passed))) WHERE gram IN (SELECT gram FROM known)),
          u AS (SELECT q.*, src, tgt, held.tu_id IS NOT NULL AS passage, greatest(src_ppl.log_ppl, tgt_ppl.log_ppl) > ln({PPL_CAP}) AS odd FROM q JOIN passed USING (tu_id) JOIN src_ppl USING (tu_id) JOIN tgt_ppl USING (tu_id) LEFT JOIN held USING (tu_id)),
          a AS (SELECT *, CASE WHEN NOT regexp_matches(src, '\\p{{L}}') OR NOT regexp_matches(tgt, '\\p{{L}}') OR src = tgt THEN 0 ELSE prob END
            * CASE WHEN list_sort(regexp_extract_all(src, '[0-9]+')) <> list_sort(regexp_extract_all(tgt, '[0-9]+')) THEN 0.5::DOUBLE ELSE 1 END
            * CASE WHEN coalesce(greatest(length(src), length(tgt))::DOUBLE / nullif(least(length(src), length(tgt)), 0), 1e9) > 2 THEN 0.7::DOUBLE ELSE 1 END AS s FROM u)
          SELECT tu_id, passage, odd, round(CASE WHEN odd THEN least(s, 0.5::DOUBLE) ELSE s END * CASE WHEN passage THEN 0.5::DOUBLE ELSE 1 END, 6) AS rank_score FROM a""",
        "budget_shortfall": f"WITH {POOL}, b AS (" + " UNION ALL ".join(f"SELECT CAST(floor({TOTAL} / {d}) AS BIGINT) * {m} AS budget" for d, m in ((100, 1), (10, 1), (10, 100))) + f""")
          , r AS (SELECT *, sum(words) OVER (ORDER BY score DESC, tu_id ROWS UNBOUNDED PRECEDING) AS total FROM pool)
          SELECT budget, count(tu_id) AS units, CAST(coalesce(sum(words), 0) AS BIGINT) AS words, CAST(budget - coalesce(sum(words), 0) AS BIGINT) AS shortfall FROM b LEFT JOIN r ON total <= budget GROUP BY budget""",
        "subset_overlap": f"""WITH {POOL}, chance AS (SELECT tu_id, round({_hash(chr(39) + 'rnd7:' + chr(39) + ' || tu_id')}::DOUBLE / 4294967296, 9) AS score, words, gold_label FROM pool), a AS ({_select(10)}), b AS ({_select(10, source='chance')})
          SELECT round((SELECT count(*) FROM a JOIN b USING (tu_id))::DOUBLE / (SELECT count(*) FROM (SELECT tu_id FROM a UNION SELECT tu_id FROM b)), 6) AS jaccard, (SELECT count(*) FROM pool WHERE gold_label = 1) AS good,
          (SELECT count(*) FROM a WHERE gold_label = 1) AS found_score, round((SELECT count(*) FROM a WHERE gold_label = 1)::DOUBLE / nullif((SELECT count(*) FROM pool WHERE gold_label = 1), 0), 6) AS recall_score,
          (SELECT count(*) FROM b WHERE gold_label = 1) AS found_chance, round((SELECT count(*) FROM b WHERE gold_label = 1)::DOUBLE / nullif((SELECT count(*) FROM pool WHERE gold_label = 1), 0), 6) AS recall_chance""",
        "langid_heldout_confusion": f"""SELECT 'function words' AS detector, lang AS truth, {confused} FROM (SELECT lang, {_detect('text')} AS pred FROM documents WHERE doc_id % 10 = 0) GROUP BY lang
          UNION ALL SELECT 'n-grams', lang, {confused} FROM (SELECT lang, lang_pred AS pred FROM documents JOIN ({NGRAM_LANGUAGES}) USING (doc_id) WHERE held_out) GROUP BY lang""",
    }
    return sql
