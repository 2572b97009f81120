"""Registered queries of the model, the lattice, the cutters and the vocabularies, with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.config import SmoothingPriors
from latticetext.functions.keyed import uniform_sql
from latticetext.operators import dictionary, gibbs, lattice, lm, subword
from latticetext.operators.chunks import distinct_chunks, to_chunks
from latticetext.sources import tables as S
from latticetext.sources.store import staged

MAX_LEN = 8
PLACES = 6

# --- SQL parts, each a common table expression ---
SENTS = "sents AS (SELECT doc_id * 1073741824 + k AS sent_id, doc_id, s[k] AS text FROM (SELECT doc_id, string_split(text, chr(10)) AS s FROM documents) d, unnest(range(1, len(s) + 1)) AS t(k))"
CHUNKS = r"chunks AS (SELECT sent_id, i - 1 AS pos, w[i] AS chunk FROM (SELECT sent_id, regexp_extract_all(text, '[^ \t\n\x0B\f\r]+') AS w FROM sents) c, unnest(range(1, len(w) + 1)) AS t(i))"
COUNTS = "counts AS (SELECT chunk AS token, count(*) AS n FROM chunks GROUP BY 1)"
CHARS = "chars AS (SELECT ch, CAST(sum(n) AS BIGINT) AS n FROM (SELECT unnest(string_split(token, '')) AS ch, n FROM counts) u GROUP BY 1)"
BIGRAMS = "bigrams AS (SELECT substr(token, i, 1) AS prev, substr(token, i + 1, 1) AS ch, CAST(sum(n) AS BIGINT) AS n FROM counts, unnest(range(1, length(token))) AS t(i) GROUP BY 1, 2)"
TOTALS = "totals AS (SELECT (SELECT CAST(sum(n) AS DOUBLE) FROM counts) AS nt, (SELECT CAST(sum(n) AS DOUBLE) FROM chars) AS y, (SELECT count(*) FROM chars) AS k)"
BASE = f"WITH {SENTS}, {CHUNKS}, {COUNTS}, {CHARS}, {BIGRAMS}, {TOTALS}"
UNI = "(coalesce({n}, 0) + 1e0 * (1e0 / y)) / (y + 1e0)"


def spelled(words: str) -> str:
    """spelled(token, g) and probs(token, p) of the tokens of a relation."""
    uni = UNI.format(n="c.n")
    return f"""letters AS (SELECT token, m, substr(token, m, 1) AS ch, CASE WHEN m > 1 THEN substr(token, m - 1, 1) END AS prev FROM {words}, unnest(range(1, length(token) + 1)) AS t(m)),
shares AS (SELECT l.token, l.m, CASE WHEN l.m = 1 THEN {uni} ELSE (coalesce(b.n, 0) + 1e0 * ({uni})) / (coalesce(p.n, 0) + 1e0) END AS share
  FROM letters l CROSS JOIN totals LEFT JOIN chars c ON l.ch = c.ch LEFT JOIN chars p ON l.prev = p.ch LEFT JOIN bigrams b ON l.prev = b.prev AND l.ch = b.ch),
spelled AS (SELECT token, list_reduce(list(share ORDER BY m), lambda a, x: a * x) AS g FROM shares GROUP BY token),
probs AS (SELECT s.token, (coalesce(c.n, 0) + 1e0 * g) / (nt + 1e0) AS p FROM spelled s CROSS JOIN totals LEFT JOIN counts c ON s.token = c.token)"""


def spans(chunks: str) -> str:
    return f"spans AS (SELECT chunk, CAST(i AS INTEGER) AS i, CAST(j AS INTEGER) AS j, substr(chunk, i - j + 1, j) AS token FROM {chunks}, unnest(range(1, length(chunk) + 1)) AS a(i), unnest(range(1, least(i, {MAX_LEN}) + 1)) AS b(j))"


OFF = f"(CASE WHEN {{i}} <= {MAX_LEN} THEN {{i}} * ({{i}} - 1) // 2 ELSE {MAX_LEN * (MAX_LEN - 1) // 2} + ({{i}} - {MAX_LEN}) * {MAX_LEN} END)"
LAT = "lat AS (SELECT chunk, length(chunk) AS n, list(coalesce(p, 0e0) ORDER BY i, j) AS ps FROM spans LEFT JOIN probs USING (token) GROUP BY chunk)"
FWD = f"fwd AS (SELECT *, list_reduce(range(1, n + 1), lambda acc, i: list_append(acc, list_reduce(list_transform(range(1, least(i, {MAX_LEN}) + 1), lambda j: ps[{OFF.format(i='i')} + j] * acc[i - j + 1]), lambda s, v: s + v)), [1e0]) AS a FROM lat)"
BWD = f"bwd AS (SELECT *, list_reduce(range(1, n + 1), lambda acc, k: list_append(acc, list_reduce(list_transform(range(1, least(k, {MAX_LEN}) + 1), lambda j: ps[{OFF.format(i='(n - k + j)')} + j] * acc[k - j + 1]), lambda s, v: s + v)), [1e0]) AS b FROM fwd)"
DISTINCT = "dchunks AS (SELECT chunk, count(*) AS n FROM chunks GROUP BY 1)"
WORDS = "words AS (SELECT DISTINCT token FROM spans)"
LATTICE = f"{BASE}, {DISTINCT}, {spans('dchunks')}, {WORDS}, {spelled('words')}, {LAT}"


def best(lat: str) -> str:
    """Best cuts: weights and last lengths by one fold, then a walk from the tail. Of equal weights the longer token."""
    off = OFF.format(i="i")
    top = f"list_reduce(list_transform(range(1, least(i, {MAX_LEN}) + 1), lambda j: {{'w': ps[{off} + j] * acc.b[i - j + 1], 'j': j}}), lambda x, y: CASE WHEN y.w >= x.w THEN y ELSE x END)"
    return f"""bests AS (SELECT chunk, n, list_reduce(range(1, n + 1), lambda acc, i: {{'b': list_append(acc.b, {top}.w), 'l': list_append(acc.l, {top}.j)}}, {{'b': [1e0], 'l': CAST([] AS BIGINT[])}}).l AS l FROM {lat}),
{chase('bests')}"""


def chase(source: str, keys: str = "") -> str:
    walk = "list_reduce(range(1, n + 1), lambda acc, z: CASE WHEN acc.i > 0 THEN {'i': acc.i - l[acc.i], 't': list_prepend(substr(chunk, acc.i - l[acc.i] + 1, l[acc.i]), acc.t)} ELSE acc END, {'i': n, 't': CAST([] AS VARCHAR[])}).t"
    return f"cuts AS (SELECT {keys}chunk, {walk} AS cut FROM {source})"


def drawn(source: str, seed: int, epoch: int, keys: str) -> str:
    off, u = OFF.format(i="i"), uniform_sql(str(seed), str(epoch), *keys.split(", "), "i")
    run = f"list_reduce(range(1, least(i, {MAX_LEN}) + 1), lambda s, j: {{'t': s.t + ps[{off} + j] * a[i - j + 1], 'j': CASE WHEN s.j > 0 THEN s.j WHEN s.t + ps[{off} + j] * a[i - j + 1] > {u} * a[i + 1] THEN j ELSE 0 END}}, {{'t': 0e0, 'j': CAST(0 AS BIGINT)}}).j"
    return f"lens AS (SELECT {keys}, chunk, n, list_transform(range(1, n + 1), lambda i: CASE WHEN {run} > 0 THEN {run} ELSE least(i, {MAX_LEN}) END) AS l FROM {source}), {chase('lens', keys + ', ')}"


# --- Spark side ---
def corpus(spark: SparkSession, d: str) -> DataFrame:
    return S.documents_corpus(spark, d)


def chunks(spark: SparkSession, d: str) -> DataFrame:
    return to_chunks(corpus(spark, d))


def counts(spark: SparkSession, d: str) -> DataFrame:
    return lm.token_counts(chunks(spark, d).select(F.col("chunk").alias("token")))


def model(spark: SparkSession, d: str, **options) -> lm.NestedUnigramModel:
    return lm.NestedUnigramModel.from_counts(counts(spark, d), SmoothingPriors(), **options)


def lats(spark: SparkSession, d: str, m: lm.NestedUnigramModel | None = None) -> DataFrame:
    return lattice.model_lattices(distinct_chunks(chunks(spark, d)), m or model(spark, d), MAX_LEN)


def _log(p) -> F.Column:
    return F.round(-F.log10(p), PLACES)


def _slash(cut: str = "cut"):
    return F.array_join(cut, "/").alias("cut")


def lm_token_counts(spark, d):
    return counts(spark, d)


def lm_char_counts(spark, d):
    return lm.char_counts(counts(spark, d))


def lm_bigram_counts(spark, d):
    return lm.bigram_counts(counts(spark, d))


def lm_bigram_counts_end(spark, d):
    return lm.bigram_counts(counts(spark, d), end_symbol=True).withColumn("ch", F.when(F.col("ch") == lm.END, "end").otherwise(F.col("ch")))


def lm_bigram_counts_sentence(spark, d):
    return lm.sentence_bigram_counts(dictionary.cut_whitespace(corpus(spark, d)))


def lm_char_unigram(spark, d):
    return model(spark, d).char_unigrams().select("ch", _log(F.col("p")).alias("neg_log10"))


def lm_char_unigram_types(spark, d):
    return model(spark, d, char_base="one_over_types").char_unigrams().select("ch", _log(F.col("p")).alias("neg_log10"))


def lm_char_bigram(spark, d):
    return model(spark, d).char_bigrams().select("prev", "ch", _log(F.col("p")).alias("neg_log10"))


def lm_spelling_prob(spark, d):
    m = model(spark, d)
    return m.spelling(m.tokens.select("token")).select("token", _log(F.col("g")).alias("neg_log10"))


def lm_token_prob(spark, d):
    m = model(spark, d)
    return m.token_probs(m.tokens.select("token")).select("token", _log(F.col("p")).alias("neg_log10"))


def lm_cut_logprob(spark, d):
    rows = chunks(spark, d).select("sent_id", F.col("chunk").alias("token"))
    return model(spark, d).cut_logprob(rows).select("sent_id", F.round("neg_log10", PLACES).alias("neg_log10"))


def lattice_spans(spark, d):
    rows = distinct_chunks(chunks(spark, d)).select("chunk", lattice.spans_of(F.col("chunk"), MAX_LEN).alias("s"))
    return rows.select("chunk", F.size("s").alias("n_spans"), F.md5(F.array_join(F.transform("s", lambda x: x["token"]), "/")).alias("tokens_md5"))


def lattice_forward(spark, d):
    rows = lattice.forward_table(lats(spark, d), MAX_LEN)
    return rows.select("chunk", "n", F.round(-F.element_at("a", -1) / F.ln(F.lit(10.0)), PLACES).alias("neg_log10_z"))


def lattice_forward_scaled(spark, d):
    rows = lattice.scaled_forward(lats(spark, d), MAX_LEN)
    return rows.select("chunk", "n", F.round(-F.col("ln_z") / F.ln(F.lit(10.0)), PLACES).alias("neg_log10_z"))


def lattice_marginals(spark, d):
    """Expected count of each token over all cuts of all chunks."""
    rows = lattice.span_marginals(lats(spark, d), MAX_LEN).join(distinct_chunks(chunks(spark, d)), "chunk")
    e = F.sum(F.col("posterior") * F.col("n"))
    return rows.groupBy("token").agg(F.when(e > 1e-12, F.round(F.log10(e), PLACES)).alias("log10_expected"))


SHORT = 6


def lattice_bruteforce(spark, d):
    """The summed weight of every cut, one by one, of chunks of at most SHORT characters: what the folds must give."""
    rows = lattice.enumerate_cuts(lats(spark, d).filter(F.col("n") <= SHORT), MAX_LEN)
    return rows.groupBy("chunk").agg(F.count("*").alias("cuts"), _log(F.sum("weight")).alias("neg_log10_z"))


def cut_best(spark, d):
    return lattice.best_cut(lats(spark, d), MAX_LEN).select("chunk", _slash())


def cut_sampled(spark, d):
    rows = gibbs.sampled_places(chunks(spark, d), model(spark, d), 7, 1, ["sent_id", "pos"], MAX_LEN)
    return rows.select("sent_id", F.col("pos").cast("long").alias("pos"), _slash())


def cut_nbest(spark, d):
    return lattice.n_best_cuts(lats(spark, d), 3, MAX_LEN).select("chunk", "rank", _slash(), F.round(-F.col("ln_weight") / F.ln(F.lit(10.0)), PLACES).alias("neg_log10"))


def gibbs_counts_after_draw(spark, d):
    """Counts after every sentence's old cut has been taken out and a draw against the start's counts put in."""
    old = dictionary.cut_whitespace(corpus(spark, d))
    c = staged(counts(spark, d), "counts")
    rows = gibbs.sampled_places(chunks(spark, d), lm.NestedUnigramModel.from_counts(c), 7, 1, ["sent_id", "pos"], MAX_LEN)
    new = rows.select("sent_id", F.col("cut").alias("tokens"))
    return gibbs.merge_counts(c, gibbs.deltas(old, new))


def gibbs_minibatch_epoch(spark, d):
    """Counts after one epoch over documents with own counts left out, in four batches, from single characters."""
    state = staged(gibbs.seed_cut(gibbs.with_chunks(corpus(spark, d)), "characters"), "start")
    start = staged(lm.token_counts(state), "counts")
    return gibbs.gibbs_epoch(state, start, batches=4, seed=3)[1]


def gibbs_collapsed_epoch(spark, d):
    return gibbs.collapsed_epoch(distinct_chunks(chunks(spark, d)), counts(spark, d), epoch=1, seed=3)


def init_retokenized(spark, d):
    """Counts of the dictionary cut with its long tokens cut again."""
    c = staged(counts(spark, d), "counts")
    new = gibbs.retokenized(c, lm.NestedUnigramModel.from_counts(c), MAX_LEN)
    rows = c.join(new, c["token"] == new["chunk"], "left")
    return rows.select(F.explode(F.coalesce("cut", F.array("token"))).alias("token"), "n").groupBy("token").agg(F.sum("n").alias("n"))


def cut_whitespace(spark, d):
    return dictionary.cut_whitespace(corpus(spark, d)).select("sent_id", F.array_join("tokens", "/").alias("cut"))


def cut_characters(spark, d):
    return dictionary.cut_characters(corpus(spark, d)).select("sent_id", F.array_join("tokens", "/").alias("cut"))


def _title_chunks(spark, d):
    rows = S.page_titles(spark, d).select(F.col("page_id").alias("sent_id"), "text")
    return to_chunks(rows, "none").select("chunk").distinct()


def cut_longest_match(spark, d):
    words = dictionary.build_dictionary(counts(spark, d), 2, MAX_LEN)
    return dictionary.cut_longest_match(_title_chunks(spark, d), words, MAX_LEN).select("chunk", _slash())


def cut_dictionary_path(spark, d):
    words = dictionary.build_dictionary(counts(spark, d), 2, MAX_LEN)
    return dictionary.cut_dictionary_path(_title_chunks(spark, d), words, MAX_LEN).select("chunk", _slash())


def subword_seed(spark, d):
    return subword.seed_pieces(distinct_chunks(chunks(spark, d)), MAX_LEN, 2)


def _subword_probs(spark, d):
    return subword.normalized(staged(subword_seed(spark, d), "pieces"))


def subword_em_round(spark, d):
    rows = subword.em_round(distinct_chunks(chunks(spark, d)), _subword_probs(spark, d), MAX_LEN)
    return rows.filter("expected > 1e-12").select("token", F.round(F.log10("expected"), PLACES).alias("log10_expected"))


def subword_best(spark, d):
    """Best paths over the seed vocabulary."""
    rows = lattice.lattices(distinct_chunks(chunks(spark, d)), _subword_probs(spark, d), MAX_LEN)
    return lattice.best_cut(rows, MAX_LEN).select("chunk", _slash())


def subword_sampled(spark, d):
    m = subword.SubwordModel(_subword_probs(spark, d), MAX_LEN, [])
    return subword.sample_subword(chunks(spark, d), m, 7, 2).select("sent_id", F.col("pos").cast("long").alias("pos"), _slash())


def subword_fitted(spark, d):
    """The vocabulary after expectation maximisation and pruning, on the benchmark texts."""
    return subword.fit_subword_unigram(distinct_chunks(to_chunks(S.benchmark_corpus(spark, d))), 600, MAX_LEN, em_rounds=1).probs


def byte_pair_pairs(spark, d):
    rows = distinct_chunks(chunks(spark, d)).select(F.filter(F.split("chunk", ""), lambda c: c != "").alias("symbols"), "n")
    return subword.pair_counts(rows)


def byte_pair_merges(spark, d):
    merges = subword.fit_byte_pair(distinct_chunks(to_chunks(S.benchmark_corpus(spark, d))), 10)
    return spark.createDataFrame([(k, a, b) for k, (a, b) in enumerate(merges, 1)], "step int, a string, b string")


def _neg(p: str) -> str:
    return f"round(-log10({p}), {PLACES})"


_SEED = "pieces AS (SELECT token, CAST(sum(d.n) AS BIGINT) AS n FROM spans JOIN dchunks d USING (chunk) GROUP BY token HAVING sum(d.n) >= 2 OR length(token) = 1)"
_PIECE_PROBS = "probs AS (SELECT token, n / (SELECT CAST(sum(n) AS DOUBLE) FROM pieces) AS p FROM pieces)"
_SUBWORD = f"WITH {SENTS}, {CHUNKS}, {DISTINCT}, {spans('dchunks')}, {_SEED}, {_PIECE_PROBS}, {LAT}"
_POST = f"post AS (SELECT s.chunk, s.token, b.a[s.i - s.j + 1] * b.ps[{OFF.format(i='s.i')} + s.j] * b.b[b.n - s.i + 1] / b.a[b.n + 1] AS q FROM spans s JOIN bwd b USING (chunk))"
_TITLES = r"""titles AS (SELECT DISTINCT array_to_string(regexp_extract_all(replace(replace(replace(replace(replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&lt;', '<'), '&gt;', '>'), '&quot;', '"'), '&#39;', ''''), '&amp;', '&'), '[^ \t\n\x0B\f\r]+'), '') AS chunk FROM pages), tchunks AS (SELECT chunk FROM titles WHERE chunk <> '')"""
_DICT = f"dict AS (SELECT token, n FROM counts WHERE n >= 2 AND length(token) <= {MAX_LEN})"
_LONGEST = f"""WITH RECURSIVE {SENTS}, {CHUNKS}, {COUNTS}, {_DICT}, {_TITLES}, {spans('tchunks')},
starts AS (SELECT chunk, i - j + 1 AS s, max(j) AS j FROM spans SEMI JOIN dict USING (token) GROUP BY 1, 2),
walk(chunk, i, cut) AS (
  SELECT chunk, CAST(1 AS BIGINT), CAST([] AS VARCHAR[]) FROM tchunks
  UNION ALL
  SELECT w.chunk, w.i + coalesce(s.j, 1), list_append(w.cut, substr(w.chunk, w.i, coalesce(s.j, 1))) FROM walk w LEFT JOIN starts s ON w.chunk = s.chunk AND w.i = s.s WHERE w.i <= length(w.chunk))
SELECT chunk, array_to_string(cut, '/') AS cut FROM walk WHERE i > length(chunk)"""
_PATH_TOP = f"list_reduce(list_transform(range(1, least(i, {MAX_LEN}) + 1), lambda j: {{'w': ps[{OFF.format(i='i')} + j] + acc.b[i - j + 1], 'j': j}}), lambda x, y: CASE WHEN y.w >= x.w THEN y ELSE x END)"
_PATH = f"""WITH {SENTS}, {CHUNKS}, {COUNTS}, {_DICT}, {_TITLES}, {spans('tchunks')},
probs AS (SELECT DISTINCT s.token, coalesce(d.n / (SELECT CAST(sum(n) AS DOUBLE) FROM dict), CASE WHEN length(s.token) = 1 THEN 1e-7 ELSE 0e0 END) AS p FROM spans s LEFT JOIN dict d USING (token)),
lat AS (SELECT chunk, length(chunk) AS n, list(CASE WHEN p > 0 THEN ln(p) ELSE CAST('-inf' AS DOUBLE) END ORDER BY i, j) AS ps FROM spans JOIN probs USING (token) GROUP BY chunk),
bests AS (SELECT chunk, n, list_reduce(range(1, n + 1), lambda acc, i: {{'b': list_append(acc.b, {_PATH_TOP}.w), 'l': list_append(acc.l, {_PATH_TOP}.j)}}, {{'b': [0e0], 'l': CAST([] AS BIGINT[])}}).l AS l FROM lat),
{chase('bests')} SELECT chunk, array_to_string(cut, '/') AS cut FROM cuts"""

# the three heaviest cuts of each prefix, by weight, then by text
_NBEST = f"""{LATTICE}, nb AS (SELECT chunk, list_reduce(range(1, n + 1), lambda acc, i: list_append(acc, list_slice(list_sort(flatten(list_transform(range(1, least(i, {MAX_LEN}) + 1), lambda j: list_transform(acc[i - j + 1], lambda c: {{'k': -(ln(ps[{OFF.format(i='i')} + j]) - c.k), 't': CASE WHEN c.t = '' THEN substr(chunk, i - j + 1, j) ELSE c.t || '/' || substr(chunk, i - j + 1, j) END}})))), 1, 3)), [[{{'k': 0e0, 't': ''}}]]) AS s FROM lat),
ranked AS (SELECT chunk, r, s[len(s)][r] AS c FROM nb, unnest(range(1, len(s[len(s)]) + 1)) AS t(r)) SELECT chunk, CAST(r AS INTEGER) AS rank, c.t AS cut, round(c.k / ln(10e0), {PLACES}) AS neg_log10 FROM ranked"""

_BEST = f"{LATTICE}, {best('lat')}"
_CUTS = "SELECT chunk, array_to_string(cut, '/') AS cut FROM cuts"
_PLACES = "placed AS (SELECT chunks.sent_id, chunks.pos, fwd.* FROM chunks JOIN fwd USING (chunk))"
_DRAWN = f"{LATTICE}, {FWD}, {_PLACES}, {drawn('placed', 7, 1, 'sent_id, pos')}"
_CHARACTERS = r"list_filter(string_split(text, ''), lambda c: NOT regexp_full_match(c, '[ \t\n\x0B\f\r]') AND c <> '')"

SQL = {
    "lm_token_counts": f"{BASE} SELECT token, n FROM counts",
    "lm_char_counts": f"{BASE} SELECT ch, n FROM chars",
    "lm_bigram_counts": f"{BASE} SELECT prev, ch, n FROM bigrams",
    "lm_bigram_counts_end": f"{BASE} SELECT prev, ch, n FROM bigrams UNION ALL SELECT right(token, 1), 'end', CAST(sum(n) AS BIGINT) FROM counts GROUP BY 1",
    "lm_bigram_counts_sentence": f"WITH {SENTS}, joined AS (SELECT array_to_string({_CHARACTERS}, '') AS s FROM sents) SELECT substr(s, i, 1) AS prev, substr(s, i + 1, 1) AS ch, count(*) AS n FROM joined, unnest(range(1, length(s))) AS t(i) GROUP BY 1, 2",
    "lm_char_unigram": f"{BASE} SELECT ch, {_neg(UNI.format(n='n'))} AS neg_log10 FROM chars CROSS JOIN totals",
    "lm_char_unigram_types": f"{BASE} SELECT ch, {_neg('(n + 1e0 * (1e0 / (k + 1))) / (y + 1e0)')} AS neg_log10 FROM chars CROSS JOIN totals",
    "lm_char_bigram": f"{BASE} SELECT b.prev, b.ch, {_neg('(b.n + 1e0 * (' + UNI.format(n='c.n') + ')) / (p.n + 1e0)')} AS neg_log10 FROM bigrams b CROSS JOIN totals JOIN chars c ON b.ch = c.ch JOIN chars p ON b.prev = p.ch",
    "lm_spelling_prob": f"{BASE}, {spelled('counts')} SELECT token, {_neg('g')} AS neg_log10 FROM spelled",
    "lm_token_prob": f"{BASE}, {spelled('counts')} SELECT token, {_neg('p')} AS neg_log10 FROM probs",
    "lm_cut_logprob": f"{BASE}, {spelled('counts')} SELECT sent_id, round(CAST(sum(CAST(round(-log10(p), 9) AS DECIMAL(38, 12))) AS DOUBLE), {PLACES}) AS neg_log10 FROM chunks JOIN probs ON chunks.chunk = probs.token GROUP BY sent_id",
    "lattice_spans": f"WITH {SENTS}, {CHUNKS}, {DISTINCT}, {spans('dchunks')} SELECT chunk, CAST(count(*) AS INTEGER) AS n_spans, md5(string_agg(token, '/' ORDER BY i, j)) AS tokens_md5 FROM spans GROUP BY chunk",
    "lattice_forward": f"{LATTICE}, {FWD} SELECT chunk, CAST(n AS INTEGER) AS n, {_neg('a[n + 1]')} AS neg_log10_z FROM fwd",
    "lattice_forward_scaled": f"{LATTICE}, {FWD} SELECT chunk, CAST(n AS INTEGER) AS n, {_neg('a[n + 1]')} AS neg_log10_z FROM fwd",
    "lattice_marginals": f"{LATTICE}, {FWD}, {BWD}, {_POST} SELECT token, CASE WHEN sum(q * d.n) > 1e-12 THEN round(log10(sum(q * d.n)), {PLACES}) END AS log10_expected FROM post JOIN dchunks d USING (chunk) GROUP BY token",
    "lattice_bruteforce": f"{LATTICE}, {FWD} SELECT chunk, CAST(1 << (n - 1) AS BIGINT) AS cuts, {_neg('a[n + 1]')} AS neg_log10_z FROM fwd WHERE n <= {SHORT}",
    "cut_best": f"{_BEST} {_CUTS}",
    "cut_nbest": _NBEST,
    "cut_sampled": f"{_DRAWN} SELECT sent_id, pos, array_to_string(cut, '/') AS cut FROM cuts",
    "gibbs_counts_after_draw": f"{_DRAWN} SELECT token, count(*) AS n FROM (SELECT unnest(cut) AS token FROM cuts) u GROUP BY token",
    "init_retokenized": f"{_BEST} SELECT token, CAST(sum(n) AS BIGINT) AS n FROM (SELECT unnest(CASE WHEN length(chunk) > {MAX_LEN} THEN cut ELSE [chunk] END) AS token, counts.n FROM cuts JOIN counts ON cuts.chunk = counts.token) u GROUP BY 1",
    "cut_whitespace": rf"WITH {SENTS} SELECT sent_id, array_to_string(regexp_extract_all(text, '[^ \t\n\x0B\f\r]+'), '/') AS cut FROM sents",
    "cut_characters": f"WITH {SENTS} SELECT sent_id, array_to_string({_CHARACTERS}, '/') AS cut FROM sents",
    "cut_longest_match": _LONGEST,
    "cut_dictionary_path": _PATH,
    "subword_seed": f"WITH {SENTS}, {CHUNKS}, {DISTINCT}, {spans('dchunks')}, {_SEED} SELECT token, n FROM pieces",
    "subword_em_round": f"{_SUBWORD}, {FWD}, {BWD}, {_POST} SELECT token, round(log10(sum(q * d.n)), {PLACES}) AS log10_expected FROM post JOIN dchunks d USING (chunk) GROUP BY token HAVING sum(q * d.n) > 1e-12",
    "subword_best": f"{_SUBWORD}, {best('lat')} {_CUTS}",
    "subword_sampled": f"{_SUBWORD}, {FWD}, {_PLACES}, {drawn('placed', 7, 2, 'sent_id, pos')} SELECT sent_id, pos, array_to_string(cut, '/') AS cut FROM cuts",
    "byte_pair_pairs": f"WITH {SENTS}, {CHUNKS}, {DISTINCT} SELECT substr(chunk, i, 1) AS a, substr(chunk, i + 1, 1) AS b, CAST(sum(n) AS BIGINT) AS n FROM dchunks, unnest(range(1, length(chunk))) AS t(i) GROUP BY 1, 2",
}

QUERIES = {
    f.__name__: f
    for f in (
        lm_token_counts, lm_char_counts, lm_bigram_counts, lm_bigram_counts_end, lm_bigram_counts_sentence, lm_char_unigram, lm_char_unigram_types, lm_char_bigram, lm_spelling_prob,
        lm_token_prob, lm_cut_logprob, lattice_spans, lattice_forward, lattice_forward_scaled, lattice_marginals, lattice_bruteforce, cut_best, cut_sampled, cut_nbest,
        gibbs_counts_after_draw, gibbs_minibatch_epoch, gibbs_collapsed_epoch, init_retokenized, cut_whitespace, cut_characters, cut_longest_match, cut_dictionary_path, subword_seed,
        subword_em_round, subword_best, subword_sampled, subword_fitted, byte_pair_pairs, byte_pair_merges,
    )
}
