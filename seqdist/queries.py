"""One query for each method, variant, baseline and measure, and the DuckDB SQL that must give the same rows."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, chunking, corpora, dsf, evaluate, events, html, io, ner, ngrams, ssf, tags, templates, text
from .session import generation
from .taggers import hmm, majority

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

# Shared parts of the SQL: sentences with words, characters and tags (a string), positions, contexts, n-grams.
WORD, SENTENCE = r"\p{L}+|\p{N}+|\S", "[^.!?]*[.!?]+|[^.!?]+"


def _sentences(name: str, rows: str) -> str:
    return f"""
{name}_p AS (SELECT doc_id, src, flatten(list_transform(string_split(text, chr(10)), lambda l: regexp_extract_all(l, '{SENTENCE}'))) AS ps FROM ({rows})),
{name}_s AS (SELECT doc_id, src, unnest(range(len(ps))) AS sent_no, unnest(ps) AS sentence FROM {name}_p),
{name}_w AS (SELECT doc_id, src, sent_no, regexp_extract_all(sentence, '{WORD}') AS words FROM {name}_s),
{name} AS (SELECT doc_id, src, sent_no::INT AS sent_no, words, regexp_extract_all(array_to_string(words, ''), '(?s).') AS chars,
  array_to_string(list_transform(words, lambda w: CASE WHEN length(w) = 1 THEN 'S' ELSE 'B' || repeat('M', length(w) - 2) || 'E' END), '') AS tags FROM {name}_w WHERE len(words) > 0)"""


EN = _sentences("gold", "SELECT doc_id, text, CAST(substr(source, 4) AS INT) AS src FROM documents WHERE lang = 'en'")
ARTICLE = "regexp_replace(regexp_extract(html, '(?s)<article>(.*?)</article>', 1), '<[^>]*>', ' ', 'g')"
for _entity, _character in html.ENTITIES.items():
    ARTICLE = f"replace({ARTICLE}, '{_entity}', '{_character}')"
PAGES = _sentences("page", f"SELECT page_id AS doc_id, {ARTICLE} AS text, 0 AS src FROM pages")


def _positions(name: str, of: str, where: str = "true") -> str:
    return f"""
{name} AS (SELECT doc_id, src, sent_no, chars, i, chars[i] AS c, CASE WHEN i > 1 THEN chars[i - 1] END AS before, CASE WHEN i < len(chars) THEN chars[i + 1] END AS after, substr(tags, i, 1) AS tag
  FROM (SELECT doc_id, src, sent_no, chars, tags, unnest(range(1, len(chars) + 1)) AS i FROM {of} WHERE {where}))"""


POS = _positions("pos", "gold")
CTX = {"basic": "c", "bigram0": "c || after", "bigram1": "before || c", "window": "before || after"}
COUNTS = "count(*) AS total, count(*) FILTER (tag = 'B') AS n_b, count(*) FILTER (tag = 'M') AS n_m, count(*) FILTER (tag = 'E') AS n_e, count(*) FILTER (tag = 'S') AS n_s"
GRAMS = r"""
occ AS (SELECT k AS len, array_to_string(chars[i : i + k - 1], '') AS s, before AS prev, CASE WHEN i + k <= len(chars) THEN chars[i + k] END AS next
  FROM (SELECT *, unnest([1, 2, 3, 4]) AS k FROM pos) WHERE i + k - 1 <= len(chars)),
gram AS (SELECT * FROM occ WHERE NOT regexp_matches(s, '\p{P}')),
ngram AS (SELECT len, s, count(*) AS n FROM gram GROUP BY len, s),
total AS (SELECT len, sum(n) AS t FROM ngram GROUP BY len)"""


def query(sql: str | None = None):
    def add(fn):
        QUERIES[fn.__name__] = fn
        if sql:
            SQL[fn.__name__] = sql
        return fn

    return add


def _en(spark: SparkSession, d: str, lo: int = 0, hi: int = 19) -> DataFrame:
    return corpora.documents(spark, d, lo, hi)


def _wide(counts: DataFrame) -> DataFrame:
    return counts.select("ctx", "total", *[F.get("counts", F.lit(i)).alias(f"n_{c}") for i, c in enumerate("bmes")])


# --- text, tags, corpora -------------------------------------------------------------------------------------------


@query(f"WITH {EN}, d AS (SELECT doc_id, regexp_extract_all(text, '{WORD}') AS ws FROM documents) SELECT doc_id, len(ws)::BIGINT AS n_words, length(array_to_string(ws, ''))::BIGINT AS n_chars FROM d")
def tok_words(spark, d):
    w = io.load(spark, d, "documents", ["doc_id", "text"]).select("doc_id", text.words(F.col("text")).alias("ws"))
    return w.select("doc_id", F.size("ws").cast("long").alias("n_words"), F.length(F.array_join("ws", "")).cast("long").alias("n_chars"))


@query(f"WITH {EN} SELECT doc_id, sent_no, len(chars)::INT AS n_chars, tags FROM gold")
def bmes_encode(spark, d):
    return _en(spark, d).select("doc_id", "sent_no", F.size("chars").alias("n_chars"), F.array_join("tags", "").alias("tags"))


@query(f"WITH {EN} SELECT doc_id, count(*) AS n_sentences, sum(len(words))::BIGINT AS n_words, md5(string_agg(array_to_string(words, ' '), chr(10) ORDER BY sent_no)) AS words_md5 FROM gold GROUP BY doc_id")
def bmes_roundtrip(spark, d):
    """Words decoded from the tags are the words that were encoded."""
    spans = tags.spans_of(F.col("tags"))
    back = F.transform(spans, lambda s: F.array_join(F.slice("chars", s["start"] + 1, s["end"] - s["start"]), ""))
    rows = _en(spark, d).select("doc_id", "sent_no", back.alias("words"))
    joined = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("sent_no", F.array_join("words", " ").alias("w")))), lambda x: x["w"]), "\n")
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_sentences"), F.sum(F.size("words")).alias("n_words"), F.md5(joined.cast("binary")).alias("words_md5"))


@query(f"WITH {EN}, {POS} SELECT src, tag, count(*) AS n FROM pos GROUP BY ROLLUP (src, tag)")
def tag_mix_rollup(spark, d):
    docs = corpora.select(io.load(spark, d, "documents", ["doc_id", "text", "lang", "source"]))
    rows = tags.encode_bmes(text.sentences(docs.select("doc_id", "text", corpora.source_number(F.col("source")).alias("src"))))
    return rows.select("src", F.explode("tags").alias("tag")).rollup("src", "tag").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {PAGES} SELECT doc_id AS page_id, count(*) AS n_sentences, sum(len(words))::BIGINT AS n_words, md5(string_agg(array_to_string(words, ' '), chr(10) ORDER BY sent_no)) AS words_md5 FROM page GROUP BY doc_id")
def html_article(spark, d):
    rows = corpora.pages(spark, d)
    joined = F.array_join(F.transform(F.sort_array(F.collect_list(F.struct("sent_no", F.array_join("words", " ").alias("w")))), lambda x: x["w"]), "\n")
    return rows.groupBy(F.col("doc_id").alias("page_id")).agg(F.count(F.lit(1)).alias("n_sentences"), F.sum(F.size("words")).alias("n_words"), F.md5(joined.cast("binary")).alias("words_md5"))


@query(f"WITH {EN}, w AS (SELECT src, unnest(words) AS w FROM gold), c AS (SELECT src, unnest(chars) AS c FROM gold) SELECT (SELECT count(DISTINCT w) FROM w WHERE src <= 7) AS word_types, (SELECT count(*) FROM w WHERE src <= 7) AS words, (SELECT count(DISTINCT c) FROM c WHERE src <= 7) AS char_types, (SELECT count(*) FROM c WHERE src <= 7) AS chars")
def corpus_stats(spark, d):
    return corpora.stats(_en(spark, d, 0, 7))


_FRACTIONS = (2, 5, 10, 20)


@query(f"WITH {EN} SELECT t AS twentieths, count(*) AS n_sentences, sum(len(words))::BIGINT AS n_words FROM gold, (SELECT unnest([2, 5, 10, 20]) AS t) WHERE src <= 7 AND ((doc_id // 20) * 7919) % 20 < t GROUP BY t")
def labeled_fractions(spark, d):
    whole = _en(spark, d, 0, 7)
    each = [corpora.fraction(whole, t).select(F.lit(t).alias("twentieths"), F.size("words").alias("n")) for t in _FRACTIONS]
    rows = each[0].unionByName(each[1]).unionByName(each[2]).unionByName(each[3])
    return rows.groupBy("twentieths").agg(F.count(F.lit(1)).alias("n_sentences"), F.sum("n").alias("n_words"))


@query(f"WITH {EN}, a AS (SELECT doc_id, sent_no, len(chars) AS n, sum(len(chars)) OVER (ORDER BY doc_id, sent_no) - len(chars) AS before FROM gold WHERE src BETWEEN 8 AND 15) SELECT doc_id, count(*) AS n_sentences, sum(n)::BIGINT AS n_chars FROM a WHERE before < 50000 GROUP BY doc_id")
def char_budget(spark, d):
    rows = corpora.take_chars(corpora.unlabeled(_en(spark, d, 8, 15)), 50_000)
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_sentences"), F.sum(F.size("chars")).alias("n_chars"))


@query(f"WITH {EN} SELECT doc_id, count(*) AS n_sentences, sum(len(words))::BIGINT AS n_words FROM gold WHERE src >= 18 AND array_to_string(chars, '') NOT IN (SELECT array_to_string(chars, '') FROM gold WHERE src <= 7) GROUP BY doc_id")
def split_antijoin(spark, d):
    rows = corpora.without_known(_en(spark, d, 18, 19), _en(spark, d, 0, 7))
    return rows.groupBy("doc_id").agg(F.count(F.lit(1)).alias("n_sentences"), F.sum(F.size("words")).alias("n_words"))


@query(f"WITH {EN}, r AS (SELECT *, row_number() OVER (PARTITION BY array_to_string(chars, '') ORDER BY doc_id, sent_no) AS k FROM gold) SELECT doc_id, sent_no, len(chars)::INT AS n_chars FROM r WHERE k = 1")
def dedup_keep_first(spark, d):
    return corpora.dedup(_en(spark, d)).select("doc_id", "sent_no", F.size("chars").alias("n_chars"))


@query(f"WITH {EN}, w AS (SELECT src, unnest(words) AS w FROM gold) SELECT w AS word FROM (SELECT w FROM w WHERE src >= 18 EXCEPT SELECT w FROM w WHERE src <= 7)")
def vocab_except(spark, d):
    vocab = lambda lo, hi: _en(spark, d, lo, hi).select(F.explode("words").alias("word"))
    return vocab(18, 19).subtract(vocab(0, 7))


@query(f"WITH {EN}, w AS (SELECT src, unnest(words) AS w FROM gold) SELECT w AS word FROM (SELECT w FROM w WHERE src >= 18 INTERSECT SELECT w FROM w WHERE src <= 7)")
def vocab_intersect(spark, d):
    vocab = lambda lo, hi: _en(spark, d, lo, hi).select(F.explode("words").alias("word"))
    return vocab(18, 19).intersect(vocab(0, 7))


# --- baseline templates --------------------------------------------------------------------------------------------


def _padded(o: int) -> str:
    return f"CASE WHEN i + {o} < 1 THEN chr(2) WHEN i + {o} > len(chars) THEN chr(3) ELSE chars[i + {o}] END"


def _same(o: int, d: int) -> str:
    return f"CASE WHEN i + {o} >= 1 AND i + {o + d} <= len(chars) AND chars[i + {o}] = chars[i + {o + d}] THEN '1' ELSE '0' END"


_FAMILY = {
    "unigram": [f"'U[{o}]=' || {_padded(o)}" for o in range(-2, 3)],
    "bigram": [f"'Bi[{o}]=' || {_padded(o)} || {_padded(o + 1)}" for o in range(-2, 2)],
    "redup1": [f"'R1[{o}]=' || {_same(o, 1)}" for o in range(-1, 2)],
    "redup2": [f"'R2[{o}]=' || {_same(o, 2)}" for o in range(-3, 2)],
}


def _template(family: str) -> None:
    sql = f"WITH {EN}, {POS}, a AS (SELECT unnest([{', '.join(_FAMILY[family])}]) AS attr FROM pos) SELECT attr, count(*) AS n FROM a GROUP BY attr"

    def run(spark, d):
        return templates.family_counts(_en(spark, d), family)

    QUERIES[f"tpl_{family}"], SQL[f"tpl_{family}"] = run, sql


for _family in _FAMILY:
    _template(_family)


# --- static statistics ---------------------------------------------------------------------------------------------


@query(f"WITH {EN}, {POS}, {GRAMS} SELECT len, s, n FROM ngram")
def ngram_counts(spark, d):
    return ngrams.counts(_en(spark, d))


@query(f"WITH {EN}, {POS}, {GRAMS} SELECT len, t::BIGINT AS total FROM total")
def ngram_totals(spark, d):
    return ngrams.totals(ngrams.counts(_en(spark, d)))


MI = f"""{GRAMS},
pair AS (SELECT la AS len_a, lb AS len_b, substr(s, 1, la) AS a, substr(s, la + 1, lb) AS b, n FROM ngram, (VALUES (1, 1), (2, 2), (1, 2), (2, 1)) AS p(la, lb) WHERE len = la + lb),
mi AS (SELECT len_a, len_b, a, b, pair.n, ln(pair.n::DOUBLE * ta.t * tb.t / (tab.t::DOUBLE * na.n * nb.n)) AS mi FROM pair
  JOIN ngram na ON na.s = a JOIN ngram nb ON nb.s = b JOIN total ta ON ta.len = len_a JOIN total tb ON tb.len = len_b JOIN total tab ON tab.len = len_a + len_b)"""


@query(f"WITH {EN}, {POS}, {MI} SELECT len_a, len_b, a, b, n, round(mi, 6) AS mi FROM mi WHERE len_a = len_b")
def mi_balanced(spark, d):
    return ssf.mutual_information(_en(spark, d), ((1, 1), (2, 2))).select("len_a", "len_b", "a", "b", "n", F.round("mi", 6).alias("mi"))


@query(f"WITH {EN}, {POS}, {MI} SELECT len_a, len_b, a, b, n, round(mi, 6) AS mi FROM mi WHERE len_a <> len_b")
def mi_imbalanced(spark, d):
    return ssf.mutual_information(_en(spark, d), ((1, 2), (2, 1))).select("len_a", "len_b", "a", "b", "n", F.round("mi", 6).alias("mi"))


@query(f"WITH {EN}, {POS}, {MI} SELECT len_a, len_b, round(round(mi, 9))::INT AS mi_int, count(*) AS n_pairs, sum(n)::BIGINT AS n FROM mi GROUP BY ALL")
def mi_discrete(spark, d):
    return ssf.mutual_information(_en(spark, d)).groupBy("len_a", "len_b", "mi_int").agg(F.count(F.lit(1)).alias("n_pairs"), F.sum("n").alias("n"))


@query(f"WITH {EN}, {POS}, {MI} SELECT len_a, len_b, a, b, n, round(mi, 6) AS mi FROM mi WHERE n >= 20 ORDER BY round(mi, 6) DESC, a, b LIMIT 50")
def topk_mi(spark, d):
    rows = ssf.mutual_information(_en(spark, d)).where("n >= 20")
    return rows.select("len_a", "len_b", "a", "b", "n", F.round("mi", 6).alias("mi")).orderBy(F.desc("mi"), "a", "b").limit(50)


PR = rf"""{GRAMS},
pr0 AS (SELECT len, s, count(*) AS n, count(*) FILTER (coalesce(regexp_matches(prev, '^\p{{P}}$'), false)) AS n_after, count(*) FILTER (coalesce(regexp_matches(next, '^\p{{P}}$'), false)) AS n_before FROM gram GROUP BY len, s),
pr AS (SELECT pr0.*, n_after::DOUBLE * t / n AS lpr, n_before::DOUBLE * t / n AS rpr FROM pr0 JOIN total USING (len))"""


@query(f"WITH {EN}, {POS}, {PR} SELECT len, s, n, n_after, round(lpr, 6) AS lpr FROM pr")
def pr_left(spark, d):
    return ssf.punctuation_rate(_en(spark, d)).select("len", "s", "n", "n_after", F.round("lpr", 6).alias("lpr"))


@query(f"WITH {EN}, {POS}, {PR} SELECT len, s, n, n_before, round(rpr, 6) AS rpr FROM pr")
def pr_right(spark, d):
    return ssf.punctuation_rate(_en(spark, d)).select("len", "s", "n", "n_before", F.round("rpr", 6).alias("rpr"))


@query(f"WITH {EN}, {POS}, {PR} SELECT len, CASE WHEN lpr > 0 THEN round(ln(lpr))::INT END AS lpr_int, CASE WHEN rpr > 0 THEN round(ln(rpr))::INT END AS rpr_int, count(*) AS n FROM pr GROUP BY ALL")
def pr_discrete(spark, d):
    return ssf.punctuation_rate(_en(spark, d)).groupBy("len", "lpr_int", "rpr_int").agg(F.count(F.lit(1)).alias("n"))


AV = f"{GRAMS}, av AS (SELECT len, s, count(DISTINCT prev) AS lav, count(DISTINCT next) AS rav FROM gram GROUP BY len, s)"


@query(f"WITH {EN}, {POS}, {AV} SELECT len, s, lav FROM av")
def av_left(spark, d):
    return ssf.accessor_variety(_en(spark, d)).select("len", "s", "lav")


@query(f"WITH {EN}, {POS}, {AV} SELECT len, s, rav FROM av")
def av_right(spark, d):
    return ssf.accessor_variety(_en(spark, d)).select("len", "s", "rav")


@query(f"WITH {EN}, {POS}, {AV} SELECT len, CASE WHEN lav > 0 THEN round(ln(lav))::INT END AS lav_int, CASE WHEN rav > 0 THEN round(ln(rav))::INT END AS rav_int, count(*) AS n FROM av GROUP BY ALL")
def av_discrete(spark, d):
    return ssf.accessor_variety(_en(spark, d)).groupBy("len", "lav_int", "rav_int").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {EN}, {POS}, {GRAMS} SELECT len, count(*) AS n_strings, count(*) AS n_near FROM ngram GROUP BY len")
def approx_av(spark, d):
    """The sketched accessor variety: strings, and those for which it is within a tenth (or one) of the exact one."""
    sents = _en(spark, d)
    exact = ssf.accessor_variety(sents).select("len", "s", "lav", "rav")
    about = ssf.accessor_variety(sents, approx=True).select("len", "s", F.col("lav").alias("l"), F.col("rav").alias("r"))
    near = lambda x, y: F.abs(F.col(x) - F.col(y)) <= F.greatest(F.lit(1.0), F.col(x) / 10)
    return exact.join(about, ["len", "s"]).groupBy("len").agg(F.count(F.lit(1)).alias("n_strings"), F.count_if(near("lav", "l") & near("rav", "r")).alias("n_near"))


@query(f"WITH {EN} SELECT src, (SELECT count(DISTINCT w) FROM (SELECT src AS o, unnest(words) AS w FROM gold) WHERE o <= g.src) AS n_words, true AS near FROM (SELECT DISTINCT src FROM gold) g")
def sketch_merge(spark, d):
    """Distinct words of the sources up to each: sketches of the sources, merged, beside the exact number (within a twentieth)."""
    docs = corpora.select(io.load(spark, d, "documents", ["doc_id", "text", "lang", "source"]))
    rows = text.sentences(docs.select("doc_id", "text", corpora.source_number(F.col("source")).alias("src"))).select("src", F.explode("words").alias("w"))
    parts = rows.groupBy("src").agg(F.hll_sketch_agg("w", F.lit(14)).alias("sketch"))  # a row a source
    upto = parts.select(F.col("src").alias("o"), "sketch").join(F.broadcast(parts.select("src")), F.col("o") <= F.col("src")).groupBy("src").agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("about"))
    first = rows.groupBy("w").agg(F.min("src").alias("src")).groupBy("src").agg(F.count(F.lit(1)).alias("new"))
    exact = parts.select("src").join(first.withColumnRenamed("src", "o"), F.col("o") <= F.col("src")).groupBy("src").agg(F.sum("new").alias("n_words"))
    return exact.join(upto, "src").select("src", "n_words", (F.abs(F.col("about") - F.col("n_words")) <= F.col("n_words") / 20).alias("near"))


def ssf_sql() -> str:
    parts = []
    for a, b in ssf.PAIRS:
        for name, shift in (("L", 0), ("R", 1)):
            parts.append(f"SELECT doc_id, sent_no, i, 'MI{name}{a}{b}=' || round(round(mi, 9))::INT AS attr FROM pos JOIN mi ON len_a = {a} AND len_b = {b} AND i + {shift - a} >= 1 AND mi.a || mi.b = array_to_string(chars[i + {shift - a} : i + {shift + b - 1}], '') AND i + {shift + b - 1} <= len(chars)")
    for k in range(1, 5):
        for side, start in (("l", 0), ("r", 1 - k)):
            for what in ("pr", "av"):
                parts.append(f"SELECT doc_id, sent_no, i, '{side}{what}{k}=' || round(ln({side}{what}))::INT AS attr FROM pos JOIN {what} t ON t.len = {k} AND {side}{what} > 0 AND i + {start} >= 1 AND i + {start + k - 1} <= len(chars) AND t.s = array_to_string(chars[i + {start} : i + {start + k - 1}], '')")
    pr, av = PR.removeprefix(GRAMS + ","), AV.removeprefix(GRAMS + ",")
    return f"WITH {EN}, {POS}, {MI}, {pr}, {av}, found AS ({' UNION ALL '.join(parts)}) SELECT attr, count(*) AS n FROM found GROUP BY attr"


@query()  # SQL needs too much memory on whole tables: tests hold it against ssf_sql() on the smallest ones
def ssf_lookup_position(spark, d):
    """All static attributes at all positions, counted by attribute."""
    sents = _en(spark, d)
    every = generation(ssf.strings(sents))  # read by each of the four
    return ssf.attribute_counts(sents, ssf.mutual_information(sents, every=every), ssf.punctuation_rate(sents, every=every), ssf.accessor_variety(sents, every=every), every=every)


# --- dynamic statistics --------------------------------------------------------------------------------------------


@query(f"WITH {EN}, {POS}, k AS ({' UNION ALL '.join(f'''SELECT '{t}' AS template, {c} AS ctx, tag FROM pos''' for t, c in CTX.items())}) SELECT template, ctx, {COUNTS} FROM k WHERE ctx IS NOT NULL GROUP BY template, ctx")
def ctx_counts(spark, d):
    rows = dsf.context_counts(_en(spark, d))
    return _wide(rows.withColumn("ctx", F.struct("template", "ctx"))).select("ctx.template", "ctx.ctx", "total", "n_b", "n_m", "n_e", "n_s")


def _dsf(template: str) -> None:
    ctx = CTX[template]
    sql = f"WITH {EN}, {POS}, k AS (SELECT {ctx} AS ctx, {COUNTS} FROM pos WHERE {ctx} IS NOT NULL GROUP BY 1) SELECT ctx, total, round(n_b / total, 6) AS p_b, round(n_m / total, 6) AS p_m, round(n_e / total, 6) AS p_e, round(n_s / total, 6) AS p_s FROM k"

    def run(spark, d):
        rows = dsf.build(dsf.context_counts(_en(spark, d), (template,)), template)
        return rows.select("ctx", "total", *[F.round(F.get("dist", F.lit(i)), 6).alias(f"p_{c}") for i, c in enumerate("bmes")])

    QUERIES[f"dsf_{template}"], SQL[f"dsf_{template}"] = run, sql


for _name in CTX:
    _dsf(_name)

WINDOW = f"k AS (SELECT before || after AS ctx, {COUNTS} FROM pos WHERE before || after IS NOT NULL GROUP BY 1)"


@query(f"WITH {EN}, {POS}, {WINDOW} SELECT ctx, (10 * n_b // total)::INT AS v_b, (10 * n_m // total)::INT AS v_m, (10 * n_e // total)::INT AS v_e, (10 * n_s // total)::INT AS v_s FROM k")
def dsf_scaled(spark, d):
    rows = dsf.build(dsf.context_counts(_en(spark, d), ("window",)), "window", scale=10)
    return rows.select("ctx", *[F.get("disc", F.lit(i)).alias(f"v_{c}") for i, c in enumerate("bmes")])


@query(f"WITH {EN}, {POS}, {WINDOW} SELECT ctx, n_b / total >= 0.25 AS b_25, n_b / total >= 0.5 AS b_50, n_b / total >= 0.75 AS b_75 FROM k")
def dsf_thresholds(spark, d):
    from . import discretize

    rows = dsf.build(dsf.context_counts(_en(spark, d), ("window",)), "window").select("ctx", discretize.thresholds(F.get("dist", F.lit(0)), [0.25, 0.5, 0.75]).alias("x"))
    return rows.select("ctx", *[F.get("x", F.lit(i)).alias(n) for i, n in enumerate(("b_25", "b_50", "b_75"))])


MODE = "CASE WHEN n_b >= greatest(n_m, n_e, n_s) THEN 'B' WHEN n_m >= greatest(n_e, n_s) THEN 'M' WHEN n_e >= n_s THEN 'E' ELSE 'S' END"


@query(f"WITH {EN}, {POS}, {WINDOW} SELECT ctx, {MODE} AS label FROM k")
def dsf_mode_label(spark, d):
    return dsf.mode_label(dsf.context_counts(_en(spark, d), ("window",))).select("ctx", "label")


@query(f"""WITH {EN}, {POS}, {PAGES}, {_positions('ppos', 'page')},
t AS ({' UNION ALL '.join(f'''SELECT '{t}' AS template, {c} AS ctx, {COUNTS} FROM ppos WHERE {c} IS NOT NULL GROUP BY 2''' for t, c in CTX.items())}),
q AS ({' UNION ALL '.join(f'''SELECT '{t}' AS template, {c} AS ctx FROM pos WHERE src BETWEEN 8 AND 15 AND {c} IS NOT NULL''' for t, c in CTX.items())}),
a AS (SELECT template, unnest(['B', 'M', 'E', 'S']) AS label, unnest([10 * n_b // total, 10 * n_m // total, 10 * n_e // total, 10 * n_s // total]) AS v FROM q JOIN t USING (template, ctx))
SELECT template || '#' || label || '=' || v::BIGINT AS attr, count(*) AS n FROM a GROUP BY 1""")
def dsf_lookup_crossed(spark, d):
    """Attributes of the in-domain corpus out of the table of the other corpus."""
    table = dsf.build(dsf.context_counts(corpora.pages(spark, d)))
    return dsf.attribute_counts(corpora.unlabeled(_en(spark, d, 8, 15)), table)


@query(f"""WITH {EN}, {POS}, k AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx, {COUNTS} FROM pos WHERE src <= 7 AND {c} IS NOT NULL GROUP BY 2""" for t, c in CTX.items())}),
m AS (SELECT template, ctx, CASE WHEN n_b >= greatest(n_m, n_e, n_s) THEN 'B' WHEN n_m >= greatest(n_e, n_s) THEN 'M' WHEN n_e >= n_s THEN 'E' ELSE 'S' END AS best FROM k),
q AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx FROM pos WHERE src BETWEEN 8 AND 15 AND {c} IS NOT NULL""" for t, c in CTX.items())}),
a AS (SELECT template, best, unnest(['B', 'M', 'E', 'S']) AS label FROM q JOIN m USING (template, ctx))
SELECT template || '#' || label || '=' || (label = best)::INT AS attr, count(*) AS n FROM a GROUP BY 1""")
def dsf_label_attributes(spark, d):
    """The rival of distributions: the majority label of each context as the attribute."""
    table = dsf.as_labels(dsf.build(dsf.context_counts(_en(spark, d, 0, 7))))
    return dsf.attribute_counts(corpora.unlabeled(_en(spark, d, 8, 15)), table)


@query(f"""WITH {EN}, {POS}, k AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx, {COUNTS} FROM pos WHERE src <= 3 AND {c} IS NOT NULL GROUP BY 2""" for t, c in CTX.items())}),
q AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx, c FROM pos WHERE src = 18 AND {c} IS NOT NULL""" for t, c in CTX.items())}),
v AS (SELECT q.template, coalesce(k.total, o.total) AS total, coalesce(k.n_b, o.n_b) AS n_b, coalesce(k.n_m, o.n_m) AS n_m, coalesce(k.n_e, o.n_e) AS n_e, coalesce(k.n_s, o.n_s) AS n_s
  FROM q LEFT JOIN k ON k.template = q.template AND k.ctx = q.ctx LEFT JOIN k o ON o.template = 'basic' AND o.ctx = q.c),
a AS (SELECT template, unnest(['B', 'M', 'E', 'S']) AS label, unnest([10 * n_b // total, 10 * n_m // total, 10 * n_e // total, 10 * n_s // total]) AS v FROM v WHERE total IS NOT NULL)
SELECT template || '#' || label || '=' || v::BIGINT AS attr, count(*) AS n FROM a GROUP BY 1""")
def dsf_backoff(spark, d):
    """Unknown bigrams and windows have the values of the character itself."""
    table = dsf.build(dsf.context_counts(_en(spark, d, 0, 3)))
    found = dsf.lookup(corpora.unlabeled(_en(spark, d, 18, 18)), table, unseen="backoff")
    return found.select(F.explode("attrs").alias("attr")).groupBy("attr").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {EN}, {POS}, {WINDOW} SELECT ctx, total, (n_b * 0.5 + n_m * 0.25)::DOUBLE AS s_b, (n_e * 0.5 + n_s * 0.25)::DOUBLE AS s_e FROM k")
def dsf_soft_counts(spark, d):
    """Counts by posteriors: here half of each gold label and a quarter of another, so that SQL can add them up."""
    soft = {"B": [0.5, 0.0, 0.0, 0.0], "M": [0.25, 0.0, 0.0, 0.0], "E": [0.0, 0.0, 0.5, 0.0], "S": [0.0, 0.0, 0.25, 0.0]}
    share = lambda t: F.coalesce(*[F.when(t == k, F.array(*map(F.lit, v))) for k, v in soft.items()])
    rows = _en(spark, d).select("chars", F.transform("tags", share).alias("posteriors"))
    counts = dsf.context_counts(rows, ("window",), weight="posteriors")
    return counts.select("ctx", "total", F.get("counts", F.lit(0)).alias("s_b"), F.get("counts", F.lit(2)).alias("s_e"))


# Tags of the in-domain corpus by the majority label of each character in L.
OWN = f"""own AS (SELECT c, {MODE} AS label FROM (SELECT c, {COUNTS} FROM pos WHERE src <= 7 GROUP BY c)),
tag_a AS (SELECT doc_id, pos.src, sent_no, i, pos.c, before, after, chars, tag AS gold, coalesce(label, 'S') AS tag FROM pos LEFT JOIN own USING (c) WHERE pos.src BETWEEN 8 AND 15)"""


def _first_tags(spark, d):
    """L, U_a with gold tags, and the majority tagger's U_a."""
    labeled, u_a = _en(spark, d, 0, 7), _en(spark, d, 8, 15)
    tagger = majority.fit(labeled)
    return labeled, u_a, tagger, tagger.transform(corpora.unlabeled(u_a))


@query(f"WITH {EN}, {POS}, {OWN} SELECT gold, tag AS pred, count(*) AS n FROM tag_a GROUP BY ALL")
def majority_tagger(spark, d):
    _, u_a, _, tagged = _first_tags(spark, d)
    both = u_a.select("doc_id", "sent_no", F.col("tags").alias("gold")).join(tagged.select("doc_id", "sent_no", F.col("tags").alias("pred")), ["doc_id", "sent_no"])
    return both.select(F.explode(F.arrays_zip("gold", "pred")).alias("x")).groupBy("x.gold", "x.pred").agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH {EN}, {POS}, {OWN}, g AS (SELECT before || after AS ctx, {COUNTS} FROM (SELECT before, after, gold AS tag FROM tag_a) WHERE before || after IS NOT NULL GROUP BY 1),
p AS (SELECT before || after AS ctx, {COUNTS} FROM tag_a WHERE before || after IS NOT NULL GROUP BY 1)
SELECT count(*) FILTER (p.ctx IS NOT NULL AND g.ctx IS NOT NULL) AS n_both, count(*) FILTER (p.ctx IS NULL) AS n_first, count(*) FILTER (g.ctx IS NULL) AS n_second,
round(sum(g.total * (abs(g.n_b / g.total - p.n_b / p.total) + abs(g.n_m / g.total - p.n_m / p.total) + abs(g.n_e / g.total - p.n_e / p.total) + abs(g.n_s / g.total - p.n_s / p.total))) / sum(g.total) FILTER (p.ctx IS NOT NULL), 6) AS l1 FROM g FULL JOIN p ON g.ctx = p.ctx""")
def dsf_divergence(spark, d):
    """How far the distributions under pseudo-labels are from those under gold labels."""
    _, u_a, _, tagged = _first_tags(spark, d)
    out = evaluate.dsf_divergence(dsf.context_counts(u_a, ("window",)), dsf.context_counts(tagged, ("window",)))
    return out.select("n_both", "n_first", "n_second", F.round("l1", 6).alias("l1"))


KEYED = "coalesce(before, chr(2)) || coalesce(after, chr(3))"
ROUND = f"""{PAGES}, {_positions('ppos', 'page')}, {OWN},
tag_b AS (SELECT doc_id, sent_no, i, ppos.c, before, after, coalesce(label, 'S') AS tag FROM ppos LEFT JOIN own USING (c)),
ta AS (SELECT {KEYED} AS ctx, {COUNTS} FROM tag_a GROUP BY 1), tb AS (SELECT {KEYED} AS ctx, {COUNTS} FROM tag_b GROUP BY 1),
da AS (SELECT ctx, concat_ws(',', (10 * n_b // total)::INT, (10 * n_m // total)::INT, (10 * n_e // total)::INT, (10 * n_s // total)::INT) AS key FROM ta),
db AS (SELECT ctx, concat_ws(',', (10 * n_b // total)::INT, (10 * n_m // total)::INT, (10 * n_e // total)::INT, (10 * n_s // total)::INT) AS key FROM tb),
la AS (SELECT key, {MODE} AS label FROM (SELECT coalesce(key, '-') AS key, {COUNTS} FROM pos LEFT JOIN da ON da.ctx = {KEYED} WHERE src <= 7 GROUP BY 1)),
lb AS (SELECT key, {MODE} AS label FROM (SELECT coalesce(key, '-') AS key, {COUNTS} FROM pos LEFT JOIN db ON db.ctx = {KEYED} WHERE src <= 7 GROUP BY 1)),
new_a AS (SELECT doc_id, sent_no, i, t.tag AS was, gold, coalesce(lb.label, 'S') AS tag FROM tag_a t LEFT JOIN db ON db.ctx = {KEYED} LEFT JOIN lb ON lb.key = coalesce(db.key, '-')),
own_a AS (SELECT doc_id, sent_no, i, t.tag AS was, gold, coalesce(la.label, 'S') AS tag FROM tag_a t LEFT JOIN da ON da.ctx = {KEYED} LEFT JOIN la ON la.key = coalesce(da.key, '-')),
new_b AS (SELECT doc_id, sent_no, i, t.tag AS was, coalesce(la.label, 'S') AS tag FROM tag_b t LEFT JOIN da ON da.ctx = {KEYED} LEFT JOIN la ON la.key = coalesce(da.key, '-'))"""


def _round(spark, d):
    labeled, u_a, tagger, tags_a = _first_tags(spark, d)
    u_b = corpora.unlabeled(corpora.pages(spark, d))
    tags_a, tags_b = generation(tags_a), generation(tagger.transform(u_b))  # each round starts from written tags
    return majority.one_round(labeled, corpora.unlabeled(u_a), u_b, tags_a, tags_b), u_a, tags_a


@query(f"WITH {EN}, {POS}, {ROUND} SELECT 'a' AS corpus, tag, count(*) AS n FROM new_a GROUP BY tag UNION ALL SELECT 'b', tag, count(*) FROM new_b GROUP BY tag")
def majority_round1(spark, d):
    """One crossed round: each corpus relabeled by the tagger and the table of the other."""
    out, _, _ = _round(spark, d)
    rows = out["a"].select(F.lit("a").alias("corpus"), F.col("label").alias("tag")).unionByName(out["b"].select(F.lit("b").alias("corpus"), F.col("label").alias("tag")))
    return rows.groupBy("corpus", "tag").agg(F.count(F.lit(1)).alias("n"))


@query(f"WITH {EN}, {POS}, {ROUND} SELECT tag, count(*) AS n, count(*) FILTER (tag = gold) AS n_right FROM own_a GROUP BY tag")
def single_corpus_round1(spark, d):
    """The one-corpus variant: the in-domain corpus relabeled with its own table."""
    out, u_a, _ = _round(spark, d)
    gold = u_a.select("doc_id", "sent_no", F.posexplode("tags").alias("pos", "gold"))
    rows = out["own"].join(gold, ["doc_id", "sent_no", "pos"])
    return rows.groupBy(F.col("label").alias("tag")).agg(F.count(F.lit(1)).alias("n"), F.count_if(F.col("label") == F.col("gold")).alias("n_right"))


@query(f"WITH {EN}, {POS}, {ROUND} SELECT count(*) AS n, count(*) FILTER (tag <> was) AS n_changed FROM new_a")
def label_churn(spark, d):
    out, u_a, tags_a = _round(spark, d)
    return evaluate.label_churn(tags_a, majority.collect(out["a"], corpora.unlabeled(u_a))).select("n", "n_changed")


# --- the loop itself: with taggers that are joins and aggregations, SQL can follow every round -----------------------

ROUNDS = 3


def _spans_sql(name: str, of: str, tag: str = "tag") -> str:
    """Spans of position rows: a word starts at the first position, at B or S, and after E or S."""
    return f"""
{name}_b AS (SELECT doc_id, sent_no, i, c, sum(CASE WHEN i = 1 OR {tag} IN ('B', 'S') OR prev IN ('E', 'S') THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id, sent_no ORDER BY i) AS w
  FROM (SELECT *, lag({tag}) OVER (PARTITION BY doc_id, sent_no ORDER BY i) AS prev FROM {of})),
{name} AS (SELECT doc_id, sent_no, min(i) - 1 AS s, max(i) AS e, string_agg(c, '' ORDER BY i) AS word FROM {name}_b GROUP BY doc_id, sent_no, w)"""


def _loop_sql(mode: str = "crossed", twentieths: int = 20) -> str:
    """curve: scores on development (d) and test (e) sentences after rounds 0 to ROUNDS; mode is 'crossed', or the one corpus.

    After round 0 a tag depends on the context alone, so corpora are counts of (ctx, tag).
    """
    some = f"src <= 7 AND ((doc_id // 20) * 7919) % 20 < {twentieths}"
    parts = [EN, POS, PAGES, _positions("ppos", "page"), f"own AS (SELECT c, {MODE} AS label FROM (SELECT c, {COUNTS} FROM pos WHERE {some} GROUP BY c))", f"lpos AS (SELECT {KEYED} AS ctx, tag FROM pos WHERE {some})"]
    parts += [
        f"a0 AS (SELECT {KEYED} AS ctx, coalesce(label, 'S') AS tag, count(*) AS n FROM pos LEFT JOIN own USING (c) WHERE src BETWEEN 8 AND 15 GROUP BY ALL)",
        f"b0 AS (SELECT {KEYED} AS ctx, coalesce(label, 'S') AS tag, count(*) AS n FROM ppos LEFT JOIN own USING (c) GROUP BY ALL)",
    ]
    for h, sources in (("d", "16, 17"), ("e", "18, 19")):
        parts += [
            f"{h}sents AS (SELECT * FROM gold WHERE src IN ({sources}) AND array_to_string(chars, '') NOT IN (SELECT array_to_string(chars, '') FROM gold WHERE src <= 7))", _positions(f"{h}pos", f"{h}sents"),
            f"{h}key AS (SELECT *, {KEYED} AS ctx FROM {h}pos)", f"{h}0 AS (SELECT doc_id, sent_no, i, p.c, coalesce(label, 'S') AS tag FROM {h}pos p LEFT JOIN own USING (c))", _spans_sql(f"{h}gs", f"{h}pos"), _spans_sql(f"{h}ps0", f"{h}0"),
        ]
    for r in range(1, ROUNDS + 1):
        for x in "ab":
            parts += [
                f"t{x}{r} AS (SELECT ctx, sum(n) AS total, " + ", ".join(f"coalesce(sum(n) FILTER (tag = '{t}'), 0) AS n_{t.lower()}" for t in "BMES") + f" FROM {x}{r - 1} GROUP BY ctx)",
                f"k{x}{r} AS (SELECT ctx, concat_ws(',', " + ", ".join(f"(10 * n_{t} // total)::INT" for t in "bmes") + f") AS key FROM t{x}{r})",
                f"l{x}{r} AS (SELECT key, {MODE} AS label FROM (SELECT coalesce(key, '-') AS key, {COUNTS} FROM lpos LEFT JOIN k{x}{r} USING (ctx) GROUP BY 1))",
            ]
        for x, by in (("a", "b"), ("b", "a")) if mode == "crossed" else (("a", "a"), ("b", "b")):
            parts.append(f"{x}{r} AS (SELECT c.ctx, coalesce(l.label, 'S') AS tag, sum(n) AS n FROM {x}{r - 1} c LEFT JOIN k{by}{r} k ON k.ctx = c.ctx LEFT JOIN l{by}{r} l ON l.key = coalesce(k.key, '-') GROUP BY ALL)")
        x = "b" if mode == "b" else "a"
        for h in "de":
            parts += [f"{h}{r} AS (SELECT doc_id, sent_no, i, q.c, coalesce(l.label, 'S') AS tag FROM {h}key q LEFT JOIN k{x}{r} k ON k.ctx = q.ctx LEFT JOIN l{x}{r} l ON l.key = coalesce(k.key, '-'))", _spans_sql(f"{h}ps{r}", f"{h}{r}")]
    each = " UNION ALL ".join(f"SELECT '{h}' AS held, {r} AS round, (SELECT count(*) FROM {h}gs) AS n_gold, (SELECT count(*) FROM {h}ps{r}) AS n_pred, (SELECT count(*) FROM {h}gs JOIN {h}ps{r} USING (doc_id, sent_no, s, e)) AS n_hit" for h in "de" for r in range(ROUNDS + 1))
    return (
        f"WITH {', '.join(parts)}, scored AS ({each}), every AS (SELECT held, round::INT AS round, n_gold, n_pred, n_hit, 2 * n_hit / (n_gold + n_pred) AS f FROM scored), curve AS (SELECT * EXCLUDE held FROM every WHERE held = 'd'),"
        " best AS (SELECT round FROM curve WHERE round > 0 ORDER BY f DESC, round LIMIT 1), test AS (SELECT * EXCLUDE held FROM every WHERE held = 'e')"
    )


def _light(spark):
    """The loop's settings with a majority tagger over distributions."""
    from . import cotrain
    from .taggers.base import MajorityTrainer

    return cotrain.Config(trainer=MajorityTrainer("window"), features=frozenset({"dsf"}), contexts=("window",), edges="sentinel", max_rounds=ROUNDS, patience=ROUNDS + 1)


def _loop(spark, d, crossed: bool):
    from . import cotrain

    c, cfg = corpora.make(spark, d), _light(spark)
    return cotrain.run(c.labeled, c.u_a, c.u_b, c.dev, cfg, "loop") if crossed else cotrain.run_single(c.labeled, c.u_a, c.dev, cfg, "loop")


@query(f"{_loop_sql()} SELECT round, n_gold, n_pred, n_hit, round(f, 6) AS f FROM curve")
def loop_majority_curve(spark, d):
    """The crossed loop over whole corpora, scored on the development sentences after every round."""
    return _loop(spark, d, True).scores(spark).select("round", "n_gold", "n_pred", "n_hit", F.round("f", 6).alias("f"))


@query(f"{_loop_sql("a")} SELECT round, n_gold, n_pred, n_hit, round(f, 6) AS f FROM curve")
def loop_single_curve(spark, d):
    """The loop on the in-domain corpus alone."""
    return _loop(spark, d, False).scores(spark).select("round", "n_gold", "n_pred", "n_hit", F.round("f", 6).alias("f"))


@query(f"{_loop_sql()} SELECT c.round, round(c.f - b.f, 6) AS delta, (SELECT min(x.round) FROM curve x, curve y WHERE y.round = {ROUNDS} AND abs(x.f - y.f) <= 0.001)::INT AS plateau FROM curve c LEFT JOIN curve b ON b.round = c.round - 1")
def loop_convergence(spark, d):
    """The change of F in each round, and the first round within 0.001 of the last."""
    curve = _loop(spark, d, True).curve(spark)
    plateau = evaluate.convergence(curve.select("round", "f"), 1e-3).select(F.col("round").alias("plateau"))
    return evaluate.curve(curve).crossJoin(F.broadcast(plateau)).select("round", F.round("delta", 6).alias("delta"), "plateau")


@query(f"{_loop_sql()}, two AS (SELECT max(f) FILTER (round = 0) AS b, max(f) FILTER (round = {ROUNDS}) AS n FROM curve) SELECT round(n - b, 6) AS gain_abs, round(n / b - 1, 6) AS gain_rel, round((n - b) / (1 - b), 6) AS error_reduction FROM two")
def gains_table(spark, d):
    """Gains of the last round over the first tagger."""
    curve = _loop(spark, d, True).curve(spark)
    two = curve.agg(F.max(F.when(F.col("round") == 0, F.col("f"))).alias("base"), F.max(F.when(F.col("round") == ROUNDS, F.col("f"))).alias("new"))
    return evaluate.gains(two, "base", "new").select(*[F.round(c, 6).alias(c) for c in ("gain_abs", "gain_rel", "error_reduction")])


_BY_PART = " UNION ALL ".join(f"(SELECT * FROM ({_loop_sql('crossed', t)} SELECT {t} / 20 AS part, (SELECT f FROM test WHERE round = 0) AS f_base, (SELECT f FROM test JOIN best USING (round)) AS f_full))" for t in _FRACTIONS)


@query(f"SELECT part, round(f_base, 6) AS f_base, round(f_full, 6) AS f_full, round(f_full - f_base, 6) AS gain_abs, round(f_full / f_base - 1, 6) AS gain_rel FROM ({_BY_PART})")
def exp_labeled_size(spark, d):
    """A tenth, a quarter, half and all of the labels: first tagger and the loop's best, on the test sentences."""
    from . import experiments

    rows = experiments.labeled_size(spark, d, _light(spark))
    return rows.select("part", *[F.round(c, 6).alias(c) for c in ("f_base", "f_full", "gain_abs", "gain_rel")])


@query(f"SELECT min(part) AS part FROM ({_BY_PART}) WHERE f_full >= (SELECT max_by(f_base, part) FROM ({_BY_PART}))")
def exp_label_efficiency(spark, d):
    """The smallest part of the labels with which the loop reaches the first tagger of all labels."""
    from . import experiments

    return experiments.label_efficiency(experiments.labeled_size(spark, d, _light(spark)))


@query(" UNION ALL ".join(f"(SELECT * FROM ({_loop_sql('crossed', t)} SELECT '{t}/20' AS run, c.round, c.n_hit, round(c.f, 6) AS f, round(c.f - b.f, 6) AS delta FROM curve c LEFT JOIN curve b ON b.round = c.round - 1))" for t in _FRACTIONS))
def exp_learning_curve(spark, d):
    """Development F after every round, for each part of the labels."""
    from . import experiments

    rows = experiments.learning_curve(spark, d, _light(spark), rounds=ROUNDS)
    return rows.select("run", "round", "n_hit", F.round("f", 6).alias("f"), F.round("delta", 6).alias("delta"))


@query(" UNION ALL ".join(f"(SELECT * FROM ({_loop_sql(m)} SELECT '{name}' AS run, n_gold, n_pred, n_hit, round(f, 6) AS f FROM test JOIN best USING (round)))" for name, m in (("in-domain alone", "a"), ("out-of-domain alone", "b"), ("crossed", "crossed"))))
def exp_one_or_two(spark, d):
    """One corpus or the other by itself, and both crossed, on the test sentences."""
    from . import experiments

    return experiments.one_or_two_corpora(spark, d, _light(spark)).select("run", "n_gold", "n_pred", "n_hit", F.round("f", 6).alias("f"))


# --- scores, baselines ---------------------------------------------------------------------------------------------


PRF = "SELECT (SELECT count(*) FROM gs) AS n_gold, (SELECT count(*) FROM ps) AS n_pred, (SELECT count(*) FROM gs JOIN ps USING (doc_id, sent_no, s, e)) AS n_hit"
FINISH = "SELECT n_gold, n_pred, n_hit, round(n_hit / n_pred, 6) AS p, round(n_hit / n_gold, 6) AS r, round(2 * n_hit / (n_gold + n_pred), 6) AS f FROM x"


def _rounded(scores: DataFrame) -> DataFrame:
    return scores.select("n_gold", "n_pred", "n_hit", *[F.round(c, 6).alias(c) for c in "prf"])


@query(f"WITH {EN}, {POS}, {OWN}, {_spans_sql('gs', 'tag_a', 'gold')}, {_spans_sql('ps', 'tag_a')}, x AS ({PRF}) {FINISH}")
def prf_words(spark, d):
    _, u_a, _, tagged = _first_tags(spark, d)
    return _rounded(evaluate.prf(tags.decode_bmes(u_a), tags.decode_bmes(tagged)))


@query(f"""WITH {EN}, {POS}, {OWN}, {_spans_sql('gs', 'tag_a', 'gold')}, {_spans_sql('ps', 'tag_a')}, v AS (SELECT DISTINCT unnest(words) AS word FROM gold WHERE src <= 7),
o AS (SELECT gs.*, v.word IS NULL AS oov, ps.s IS NOT NULL AS hit FROM gs LEFT JOIN ps USING (doc_id, sent_no, s, e) LEFT JOIN v ON v.word = gs.word)
SELECT count(*) AS n_gold, count(*) FILTER (oov) AS n_oov, count(*) FILTER (oov AND hit) AS n_oov_hit, count(*) FILTER (NOT oov AND hit) AS n_iv_hit FROM o""")
def oov_recall(spark, d):
    labeled, u_a, _, tagged = _first_tags(spark, d)
    out = evaluate.oov_recall(tags.decode_bmes(u_a), tags.decode_bmes(tagged), labeled.select(F.explode("words").alias("word")))
    return out.select("n_gold", "n_oov", "n_oov_hit", "n_iv_hit")


def _segmented(name: str, cut: str, more: str) -> str:
    return f"""WITH {EN}, {POS}, {more},
cutp AS (SELECT *, substr('', 1) AS x, CASE WHEN i = 1 OR {cut} THEN 'B' ELSE 'M' END AS mark FROM {name}),
gs0 AS (SELECT doc_id, sent_no, i, c, tag AS mark FROM pos), {_spans_sql('gs', 'gs0', 'mark')}, {_spans_sql('ps', 'cutp', 'mark')}, x AS ({PRF}) {FINISH}"""


@query(_segmented("pm", "coalesce(round(mi, 6), -1e9) < 0", f"{MI}, pm AS (SELECT pos.*, mi.mi FROM pos LEFT JOIN mi ON len_a = 1 AND len_b = 1 AND mi.a = before AND mi.b = pos.c)"))
def unsup_mi_segment(spark, d):
    sents = _en(spark, d)
    return _rounded(evaluate.prf_tags(baselines.unsup_mi_segment(sents.withColumn("gold", F.col("tags")).drop("words"), ssf.mutual_information(sents, ((1, 1),)))))


@query(_segmented("pa", "(coalesce(r.rav, 1e12) >= 3 AND coalesce(l.lav, 1e12) >= 3)".replace("r.rav", "rav").replace("l.lav", "lav"), f"{AV}, pa AS (SELECT pos.*, x.rav, y.lav FROM pos LEFT JOIN av x ON x.len = 2 AND i > 2 AND x.s = chars[i - 2] || before LEFT JOIN av y ON y.len = 2 AND y.s = pos.c || after)"))
def unsup_av_segment(spark, d):
    sents = _en(spark, d)
    return _rounded(evaluate.prf_tags(baselines.unsup_av_segment(sents.withColumn("gold", F.col("tags")).drop("words"), ssf.accessor_variety(sents, 2))))


@query(f"WITH {EN}, {POS} SELECT 'emission' AS kind, tag AS label, c AS what, count(*) AS n FROM pos GROUP BY tag, c UNION ALL SELECT 'step', tag, coalesce(nx, '$'), count(*) FROM (SELECT tag, lead(tag) OVER (PARTITION BY doc_id, sent_no ORDER BY i) AS nx FROM pos) GROUP BY 2, 3 UNION ALL SELECT 'step', '^', tag, count(*) FROM pos WHERE i = 1 GROUP BY tag")
def hmm_counts(spark, d):
    return hmm.counts(_en(spark, d))


# --- entities, events, chunks --------------------------------------------------------------------------------------

SURFACES = " UNION ALL ".join(f"SELECT doc_id, '{k}' AS kind, unnest(regexp_extract_all(text, '{p}')) AS surface FROM documents" for k, p in ner.PATTERNS.items())


@query(f"SELECT doc_id, kind, surface, count(*) AS n FROM ({SURFACES}) GROUP BY ALL")
def ner_gold_entities(spark, d):
    return ner.surfaces(io.load(spark, d, "documents", ["doc_id", "text"])).groupBy("doc_id", "kind", "surface").agg(F.count(F.lit(1)).alias("n"))


KNOWN = f"e AS ({SURFACES}), f AS (SELECT e.*, CAST(substr(source, 4) AS INT) AS src FROM e JOIN documents USING (doc_id)), seen AS (SELECT DISTINCT kind, surface FROM f WHERE src <= 7)"


#: A rule tagger that is wider and narrower than the gold patterns.
RULES = {"EMAIL": r"[^ \n]+@[^ \n]+", "SECRET": r"\b[0-9a-f]{32,64}\b", "CARD": r"\b[0-9]{12,19}\b", "IP": r"\b10\.[0-9.]+\b", "PHONE": r"\([0-9]{3}\) [0-9]{3}-[0-9]{4}", "LICENSE": r"(?:Released|Licensed|licensed) under (?:the )?[A-Z][^\n.]*"}
GUESSES = " UNION ALL ".join(f"SELECT doc_id, '{k}' AS kind, unnest(regexp_extract_all(text, '{p}')) AS surface FROM documents" for k, p in RULES.items())
_OCCURRENCES = "SELECT doc_id, kind, surface, src, row_number() OVER (PARTITION BY doc_id, kind, surface) AS k FROM"


@query(f"""WITH {KNOWN}, p AS (SELECT g.*, CAST(substr(source, 4) AS INT) AS src FROM ({GUESSES}) g JOIN documents USING (doc_id)),
go AS ({_OCCURRENCES} f WHERE src >= 16), po AS ({_OCCURRENCES} p WHERE src >= 16),
j AS (SELECT coalesce(go.kind, po.kind) AS kind, go.kind IS NOT NULL AS g, po.kind IS NOT NULL AS p, go.kind IS NOT NULL AND seen.kind IS NULL AS o
  FROM go FULL JOIN po ON go.doc_id = po.doc_id AND go.kind = po.kind AND go.surface = po.surface AND go.k = po.k LEFT JOIN seen ON seen.kind = go.kind AND seen.surface = go.surface),
x AS (SELECT kind, count(*) FILTER (g) AS n_gold, count(*) FILTER (p) AS n_pred, count(*) FILTER (g AND p) AS n_hit, count(*) FILTER (o) AS n_oov, count(*) FILTER (o AND p) AS n_oov_hit FROM j GROUP BY GROUPING SETS ((kind), ()))
SELECT kind, n_gold, n_pred, n_hit, n_oov, n_oov_hit, round(CASE WHEN n_pred > 0 THEN n_hit / n_pred ELSE 0 END, 6) AS p, round(CASE WHEN n_gold > 0 THEN n_hit / n_gold ELSE 0 END, 6) AS r, round(2 * n_hit / (n_gold + n_pred), 6) AS f FROM x""")
def entity_prf_grouping_sets(spark, d):
    """A rule tagger's entities of the held-out sources against the gold ones: scores by kind and in all, and those that the
    labeled sources don't have."""
    docs = io.load(spark, d, "documents", ["doc_id", "text", "source"])
    src = docs.select("doc_id", corpora.source_number(F.col("source")).alias("src"))
    gold, guessed = ner.surfaces(docs).join(src, "doc_id"), ner.surfaces(docs, RULES).join(src.where("src >= 16"), "doc_id")
    seen = gold.where("src <= 7").select("kind", "surface").distinct()
    scores = evaluate.surface_prf(gold.where("src >= 16"), guessed, seen)
    return scores.select("kind", "n_gold", "n_pred", "n_hit", "n_oov", "n_oov_hit", *[F.round(c, 6).alias(c) for c in "prf"])


@query(f"""WITH {EN}, {POS}, {OWN}, {_spans_sql('gs', 'tag_a', 'gold')}, {_spans_sql('ps', 'tag_a')}
SELECT (g.e - g.s)::BIGINT AS gold_len, (p.e - p.s)::BIGINT AS pred_len, count(*) AS n FROM gs g JOIN ps p ON g.doc_id = p.doc_id AND g.sent_no = p.sent_no AND g.s < p.e AND p.s < g.e GROUP BY ALL""")
def entity_overlap_range_join(spark, d):
    """Partial matches: spans of gold and output that overlap."""
    _, u_a, _, tagged = _first_tags(spark, d)
    rows = ner.overlaps(tags.decode_bmes(u_a), tags.decode_bmes(tagged))
    return rows.groupBy((F.col("g_end") - F.col("g_start")).cast("long").alias("gold_len"), (F.col("p_end") - F.col("p_start")).cast("long").alias("pred_len")).agg(F.count(F.lit(1)).alias("n"))


SESSION = """ev AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) > 28800000000 THEN 1 ELSE 0 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
se AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM ev),
st AS (SELECT *, row_number() OVER (PARTITION BY user_id, session ORDER BY ts, event_id) AS k, count(*) OVER (PARTITION BY user_id, session) AS m FROM se),
et AS (SELECT user_id, event_type, ts, event_id, CASE WHEN m = 1 THEN 'S' WHEN k = 1 THEN 'B' WHEN k = m THEN 'E' ELSE 'M' END AS tag FROM st)"""


@query(f"WITH {SESSION} SELECT user_id, string_agg(tag, '' ORDER BY ts, event_id) AS tags FROM et GROUP BY user_id")
def events_session_bmes(spark, d):
    return events.labeled(io.load(spark, d, "events")).select(F.col("doc_id").alias("user_id"), F.array_join("tags", "").alias("tags"))


SYMBOLS = "en AS (SELECT *, CASE WHEN length(event_type) > 1 THEN chr(31) || event_type || chr(31) ELSE event_type END AS c FROM et), es AS (SELECT user_id, c, tag, lag(c) OVER w AS before, lead(c) OVER w AS after FROM en WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))"


@query(f"WITH {SESSION}, {SYMBOLS} SELECT before || after AS ctx, {COUNTS} FROM es WHERE before || after IS NOT NULL GROUP BY 1")
def events_dsf_window(spark, d):
    """Contexts of symbols longer than a character: each stands between marks, so that none is taken for another."""
    return _wide(dsf.context_counts(events.labeled(io.load(spark, d, "events")), ("window",)))


@query(f"""WITH {SESSION}, {SYMBOLS}, k AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx, {COUNTS} FROM es WHERE user_id % 2 = 0 AND {c} IS NOT NULL GROUP BY 2""" for t, c in CTX.items())}),
q AS ({' UNION ALL '.join(f"""SELECT '{t}' AS template, {c} AS ctx FROM es WHERE user_id % 2 = 1 AND {c} IS NOT NULL""" for t, c in CTX.items())})
SELECT template, count(*) AS n FROM q JOIN k USING (template, ctx) GROUP BY template""")
def events_dsf_found(spark, d):
    """How many positions of one half of the users find their context in the table of the other half, by the tagger's own lookup."""
    from . import featurize

    rows = events.labeled(io.load(spark, d, "events"))
    lookups, _ = featurize.dsf_lookup(dsf.build(dsf.context_counts(rows.where("doc_id % 2 = 0"))))
    return featurize.found_by_template(rows.where("doc_id % 2 = 1"), lookups)


@query("SELECT CAST(date_trunc('day', ts) AS DATE) AS day, event_type, count(*) AS n FROM events GROUP BY ALL")
def events_tumbling(spark, d):
    rows = io.load(spark, d, "events", ["ts", "event_type"]).groupBy(F.window(F.col("ts").cast("timestamp"), "1 day").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return rows.select(F.to_date("w.start").alias("day"), "event_type", "n")


@query("WITH g AS (SELECT user_id, ts, event_id AS gen FROM events WHERE event_type = 'signup') SELECT event_id, (SELECT max(struct_pack(t := g.ts, x := g.gen)) FROM g WHERE g.user_id = e.user_id AND g.ts <= e.ts).x AS gen FROM events e")
def events_asof_generation(spark, d):
    """Each event with the user's latest signup not after it."""
    rows = io.load(spark, d, "events")
    return events.as_of(rows, rows.where("event_type = 'signup'").select("user_id", "ts", F.col("event_id").alias("gen"))).select("event_id", "gen")


CHUNK = r"""ch AS (SELECT doc_id, sent_no, list_filter(list_transform(string_split(array_to_string(list_transform(words, lambda w: CASE WHEN regexp_matches(w, '^\p{P}$') THEN chr(1) ELSE w END), ' '), chr(1)), lambda x: trim(x)), lambda x: x <> '') AS cs FROM gold),
cn AS (SELECT doc_id, sent_no, array_to_string(list_transform(cs, lambda x: CASE WHEN len(string_split(x, ' ')) = 1 THEN 'S' ELSE 'B' || repeat('M', len(string_split(x, ' ')) - 2) || 'E' END), '') AS tags FROM ch WHERE len(cs) > 0)"""


@query(f"WITH {EN}, {CHUNK} SELECT doc_id, sent_no, tags FROM cn")
def chunk_bmes(spark, d):
    return chunking.labeled(_en(spark, d)).select("doc_id", "sent_no", F.array_join("tags", "").alias("tags"))


@query(f"WITH {EN}, w AS (SELECT src, unnest(words) AS w FROM gold), n AS (SELECT src, w AS word, count(*) AS n FROM w GROUP BY ALL), r AS (SELECT *, row_number() OVER o AS place, rank() OVER (PARTITION BY src ORDER BY n DESC) AS rank, ntile(4) OVER o AS quarter FROM n WINDOW o AS (PARTITION BY src ORDER BY n DESC, word)) SELECT src, word, n, place, rank, quarter FROM r WHERE place <= 20")
def ranked_words(spark, d):
    """Each source's most frequent words, by ranking windows over counted words."""
    from pyspark.sql import Window

    docs = corpora.select(io.load(spark, d, "documents", ["doc_id", "text", "lang", "source"]))
    rows = text.sentences(docs.select("doc_id", "text", corpora.source_number(F.col("source")).alias("src"))).select("src", F.explode("words").alias("word")).groupBy("src", "word").agg(F.count(F.lit(1)).alias("n"))
    order = Window.partitionBy("src").orderBy(F.desc("n"), "word")
    ranked = rows.select("src", "word", "n", F.row_number().over(order).cast("long").alias("place"), F.rank().over(Window.partitionBy("src").orderBy(F.desc("n"))).cast("long").alias("rank"), F.ntile(4).over(order).cast("long").alias("quarter"))
    return ranked.where("place <= 20")


@query("SELECT d.doc_id, d.n_chars, (SELECT count(*) FROM labels l WHERE l.doc_id = d.doc_id) AS n_labels FROM documents d WHERE d.n_chars > (SELECT avg(n_chars) FROM documents) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.quality = 1) AND d.doc_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)")
def subqueries(spark, d):
    """Scalar, EXISTS and NOT IN subqueries over the views: Catalyst makes joins of them."""
    from . import api

    api.register(spark, d, ("documents", "labels"))
    return spark.sql("SELECT d.doc_id, d.n_chars, (SELECT count(*) FROM labels l WHERE l.doc_id = d.doc_id) AS n_labels FROM documents d WHERE d.n_chars > (SELECT avg(n_chars) FROM documents) AND EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id AND l.quality = 1) AND d.doc_id NOT IN (SELECT doc_id FROM labels WHERE toxic = 1)")


@query(f"WITH {EN} SELECT s.scheme, t.tag, count(*) AS n FROM (SELECT 'bi' AS scheme, unnest(flatten(list_transform(words, lambda w: list_transform(range(length(w)), lambda i: CASE WHEN i = 0 THEN 'B' ELSE 'I' END)))) AS tag FROM gold) t, (SELECT unnest(['bi', 'bio']) AS scheme) s GROUP BY ALL")
def other_tag_sets(spark, d):
    """Two-tag encodings of the same words."""
    words_ = text.sentences(corpora.select(io.load(spark, d, "documents", ["doc_id", "text", "lang", "source"])).select("doc_id", "text"))
    each = [tags.encode_bmes(words_, scheme=x).select(F.lit(x).alias("scheme"), F.explode("tags").alias("tag")) for x in ("bi", "bio")]
    return each[0].unionByName(each[1]).groupBy("scheme", "tag").agg(F.count(F.lit(1)).alias("n"))


@query(f"""WITH {EN}, {POS}, {', '.join(f"{k}_a AS (SELECT DISTINCT unnest([{', '.join(v)}]) AS attr FROM pos WHERE src <= 7)" for k, v in _FAMILY.items())} {' UNION ALL '.join(f"SELECT '{k}' AS family, count(*) AS n_attributes FROM {k}_a" for k in _FAMILY)}""")
def model_size(spark, d):
    """Distinct attributes of each family in the labeled text: the size of the model before hashing."""
    sents, out = _en(spark, d, 0, 7), None
    for family in _FAMILY:
        row = templates.family_counts(sents, family).agg(F.count(F.lit(1)).alias("n_attributes")).select(F.lit(family).alias("family"), "n_attributes")
        out = row if out is None else out.unionByName(row)
    return out


# --- taggers: no SQL says what they learn; tests hold the kernels against enumeration ------------------------------


@query()
def crf_segment(spark, d):
    """A CRF of baseline attributes, trained on the labeled sources, segments the test sources: scores."""
    from . import featurize
    from .taggers import crf

    labeled, test = (generation(_en(spark, d, *of).select("doc_id", "sent_no", "chars", "tags")) for of in ((0, 7), (18, 19)))
    model = crf.fit(labeled, featurize.Featurizer(bits=16), epochs=2, optimizer="mix")
    return evaluate.prf_tags(model.transform(test.select("doc_id", "sent_no", "chars", F.col("tags").alias("gold"))))


@query()
def crf_marginals(spark, d):
    """Posterior of each tag on the best path of the test sentences."""
    from . import featurize
    from .taggers import crf

    model = crf.fit(generation(_en(spark, d, 0, 7).select("doc_id", "sent_no", "chars", "tags")), featurize.Featurizer(bits=16), epochs=2, optimizer="mix")
    return model.marginals(corpora.unlabeled(_en(spark, d, 18, 19))).select("doc_id", "sent_no", F.array_join("tags", "").alias("tags"), F.round("confidence", 4).alias("confidence"))


@query()
def cotrain_small(spark, d):
    """The crossed loop over the whole corpora with all labels: the curve."""
    from . import cotrain

    c = corpora.make(spark, d)
    return cotrain.run(c.labeled, c.u_a, c.u_b, c.dev).curve(spark)


@query()
def cv_choose_n(spark, d):
    """Cross-validation of the integer that distributions are multiplied with, over the whole corpora."""
    from . import cotrain

    c = corpora.make(spark, d)
    scores, _ = cotrain.choose_scale(c.labeled, c.u_a, c.u_b)
    return spark.createDataFrame([(s["scale"], s["fold"], float(s["f"])) for s in scores], "scale int, fold int, f double")


_DETAILS = " UNION ALL ".join(
    f"SELECT '{name}' AS corpus, (SELECT count(DISTINCT w) FROM (SELECT unnest(words) AS w FROM {of} WHERE {where})) AS word_types, (SELECT sum(len(words))::BIGINT FROM {of} WHERE {where}) AS words, (SELECT count(DISTINCT c) FROM (SELECT unnest(chars) AS c FROM {of} WHERE {where})) AS char_types, (SELECT sum(len(chars))::BIGINT FROM {of} WHERE {where}) AS chars"
    for name, of, where in (("labeled", "gold", "src <= 7"), ("in_domain", "gold", "src BETWEEN 8 AND 15"), ("out_of_domain", "page", "true"), ("conversations", "conv", "true"))
)


@query(f"WITH {EN}, {PAGES}, {_sentences('conv', 'SELECT conv_id * 1000 + turn AS doc_id, text, 0 AS src FROM conversations')} {_DETAILS}")
def corpus_details(spark, d):
    """Sizes of all corpora."""
    from . import experiments

    return experiments.corpus_details(spark, d)
