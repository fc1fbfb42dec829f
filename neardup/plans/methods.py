"""Every method and measure as a query over the given tables, with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from neardup.functions import html as H
from neardup.functions import text as X
from neardup.operators import blocks as B
from neardup.operators import cluster as C
from neardup.operators import content as M
from neardup.operators import evaluate as E
from neardup.operators import gold as G
from neardup.operators import histogram as N
from neardup.operators import lsh as L
from neardup.operators import near_join as J
from neardup.operators import pair_tiles as P
from neardup.operators import shingle as K
from neardup.operators import similarity as S
from neardup.operators import tiles as T
from neardup.plans import oracles as O
from neardup.session import checked_broadcast, persist_table, table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def pages(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "pages")


def doc_words(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "documents").select(F.col("doc_id").alias("id"), X.tokens(F.col("text")).alias("tokens"))


def page_sh(spark: SparkSession, sf: str, alpha: int = 2, how: str = "strip_only", least: int = 1) -> DataFrame:
    return persist_table(K.shingles(B.page_words(pages(spark, sf), how, least), alpha), "shingles")


def doc_sh(spark: SparkSession, sf: str, alpha: int = 4) -> DataFrame:
    return persist_table(K.shingles(doc_words(spark, sf), alpha), "shingles")


def near_pages(spark: SparkSession, sf: str, t: float) -> DataFrame:
    """(id_a, id_b, score) of pages whose shingles of two words reach ``t``."""
    return J.near_pairs(B.page_words(pages(spark, sf)), t)


def rounded(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.select(*[F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in df.dtypes])


def joined(c: str) -> str:
    return f"array_to_string({c}, ' ')"


# Text and pages

query("m_tokens", f"SELECT doc_id, len({O.tok('text')}) AS n, md5(array_to_string({O.tok('text')}, ' ')) AS digest FROM documents")(
    lambda s, d: table(s, d, "documents").select("doc_id", F.size(X.tokens(F.col("text"))).cast("long").alias("n"), F.md5(F.array_join(X.tokens(F.col("text")), " ")).alias("digest"))
)
query("m_normalize", f"SELECT doc_id, array_to_string({O.tok('text')}, ' ') AS norm FROM documents")(lambda s, d: table(s, d, "documents").select("doc_id", X.normalize(F.col("text")).alias("norm")))
query("m_unsegmented", f"SELECT doc_id, array_to_string({O.tok('text')}, '') AS plain FROM documents")(lambda s, d: table(s, d, "documents").select("doc_id", X.unsegmented(F.col("text")).alias("plain")))
query("m_tokens_segmented", r"SELECT doc_id, len(regexp_extract_all(lower(text), '[\p{L}\p{N}]')) AS n FROM documents")(
    lambda s, d: table(s, d, "documents").select("doc_id", F.size(X.tokens(F.col("text"), segmenter=lambda c: F.regexp_extract_all(F.lower(c), F.lit(r"[\p{L}\p{N}]"), F.lit(0)))).cast("long").alias("n"))
)
query("m_tokens_han", f"SELECT doc_id, len({O.tok('text')}) AS n FROM documents")(lambda s, d: table(s, d, "documents").select("doc_id", F.size(X.tokens(F.col("text"), mode="han")).cast("long").alias("n")))
query("m_html_repair")(lambda s, d: B.repair(pages(s, d)).select("page_id", F.size("parts").alias("parts"), "ok"))
CUT_OFF = r"regexp_matches(regexp_replace(coalesce(html, ''), '(?s)<!--.*?-->', '', 'g'), '(?s)<!--|<[A-Za-z/!?][^<>]*$')"
query("m_html_discarded", f"SELECT count(*) AS n_pages, count(*) FILTER (WHERE {CUT_OFF}) AS n_discarded FROM pages")(lambda s, d: B.discarded(pages(s, d)))
query("m_strip_only", f"SELECT page_id, md5({O.sub(O.sub('html', '(?is)<script\\b.*?</script\\s*>', chr(39) + ' ' + chr(39)), '(?is)<style\\b.*?</style\\s*>', chr(39) + ' ' + chr(39))}) AS digest FROM pages")(
    lambda s, d: pages(s, d).select("page_id", F.md5(H.strip_scripts(F.col("html"))).alias("digest"))
)
BLOCK_ROWS = "SELECT page_id, block_no, n_tokens, array_to_string(tokens, ' ') AS words, {} AS anchor_tokens, tag_before, tag_after FROM blocks"
ANCHORS = "len(" + O.piece_words("array_to_string(regexp_extract_all(piece, chr(57344) || '([^' || chr(57345) || ']*)', 1), ' ')") + ")::INTEGER"
block_rows = lambda b: b.select("page_id", "block_no", "n_tokens", F.array_join("tokens", " ").alias("words"), "anchor_tokens", "tag_before", "tag_after")
query("m_blocks", f"WITH {O.blocks()} {BLOCK_ROWS.format(ANCHORS)}")(lambda s, d: block_rows(B.blocks(pages(s, d))))
query("m_blocks_whole_page", f"WITH {O.blocks(how='whole_page')} {BLOCK_ROWS.format(ANCHORS)}")(lambda s, d: block_rows(B.blocks(pages(s, d), how="whole_page")))
query("m_blocks_custom", f"WITH {O.blocks(inline=['b', 'i'])} SELECT page_id, block_no, n_tokens, array_to_string(tokens, ' ') AS words FROM blocks")(
    lambda s, d: B.blocks(pages(s, d), inline=["b", "i"]).select("page_id", "block_no", "n_tokens", F.array_join("tokens", " ").alias("words"))
)
query("m_blocks_arrow", f"WITH {O.blocks()} SELECT page_id, block_no, n_tokens, array_to_string(tokens, ' ') AS words FROM blocks")(
    lambda s, d: B.blocks(pages(s, d), engine="arrow").select("page_id", "block_no", "n_tokens", F.array_join("tokens", " ").alias("words"))
)
query("m_min_block", f"WITH {O.blocks()} SELECT page_id, block_no, n_tokens FROM blocks WHERE n_tokens >= 8")(lambda s, d: B.min_block(B.blocks(pages(s, d)), 8).select("page_id", "block_no", "n_tokens"))
query("m_page_tokens", f"WITH {O.blocks()}, {O.page_words('pw', least='5')} SELECT id, len(tokens) AS n, md5({joined('tokens')}) AS digest FROM pw")(
    lambda s, d: B.page_tokens(B.min_block(B.blocks(pages(s, d)), 5), pages(s, d)).select("id", F.size("tokens").cast("long").alias("n"), F.md5(F.array_join("tokens", " ")).alias("digest"))
)
query("m_page_words", f"WITH {O.blocks()}, {O.page_words('pw', least='12')} SELECT id, len(tokens) AS n, md5({joined('tokens')}) AS digest FROM pw")(
    lambda s, d: B.page_words(pages(s, d), least=12).select("id", F.size("tokens").cast("long").alias("n"), F.md5(F.array_join("tokens", " ")).alias("digest"))
)
query("m_shingles_blockwise", f"WITH {O.blocks()} SELECT page_id AS id, count(DISTINCT sh) AS n FROM (SELECT page_id, unnest({O.shingle_list(2)}) AS sh FROM blocks) GROUP BY 1")(
    lambda s, d: K.block_shingles(B.blocks(pages(s, d))).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
)
META = r"""SELECT page_id, trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1)) AS title, trim(regexp_extract(html, '(?is)<h1>(.*?)</h1>', 1)) AS heading, split_part(split_part(url, '://', 2), '/', 2) AS lang,
  regexp_replace(split_part(split_part(url, '://', 2), '/', 1), '^(www|m)\.', '') AS source, regexp_extract(split_part(split_part(url, '://', 2), '/', 3), '^\d+')::BIGINT AS doc_id FROM pages"""
query("m_page_meta", META)(lambda s, d: B.page_meta(pages(s, d)).select("page_id", "title", "heading", "lang", "source", "doc_id"))
query("m_first_page", r"SELECT page_id FROM pages WHERE coalesce(nullif(regexp_extract(url, '[?&]page=(\d+)', 1), ''), '1') = '1'")(lambda s, d: B.first_page_only(pages(s, d)).select("page_id"))

# Features and content

query("m_feat_bow", f"WITH {O.blocks()} SELECT page_id, block_no, word, count(*) AS n FROM (SELECT page_id, block_no, unnest(tokens) AS word FROM blocks) GROUP BY ALL")(
    lambda s, d: B.blocks(pages(s, d)).select("page_id", "block_no", F.explode("tokens").alias("word")).groupBy("page_id", "block_no", "word").agg(F.count(F.lit(1)).alias("n"))
)
query("m_feat_numeric", f"WITH {O.blocks()} SELECT page_id, block_no, n_tokens, round({ANCHORS} / n_tokens, 6) AS anchor_share FROM blocks")(
    lambda s, d: B.blocks(pages(s, d)).select("page_id", "block_no", "n_tokens", F.round(F.col("anchor_tokens") / F.col("n_tokens"), 6).alias("anchor_share"))
)
query("m_feat_tags", f"WITH {O.blocks()} SELECT page_id, block_no, tag_before, tag_after, lag(tag_after) OVER w AS last_after, lead(tag_before) OVER w AS next_before FROM blocks WINDOW w AS (PARTITION BY page_id ORDER BY block_no)")(
    lambda s, d: (lambda b, w: b.select("page_id", "block_no", "tag_before", "tag_after", F.lag("tag_after").over(w).alias("last_after"), F.lead("tag_before").over(w).alias("next_before")))(B.blocks(pages(s, d)), __import__("pyspark").sql.Window.partitionBy("page_id").orderBy("block_no"))
)
STOPS = "[" + ", ".join(f"'{w}'" for w in sorted(set(M.STOP_WORDS))) + "]"
query("m_feat_nonstop", f"WITH {O.blocks()} SELECT page_id, block_no, round(len(list_filter(tokens, lambda t: NOT list_contains({STOPS}, t))) / len(tokens), 6) AS nonstop FROM blocks")(
    lambda s, d: B.blocks(pages(s, d)).select("page_id", "block_no", F.round(M.nonstop_share(F.col("tokens")), 6).alias("nonstop"))
)
query("m_feat_entities", r"SELECT doc_id, len(regexp_extract_all(text, '[\p{Ll},;:] (\p{Lu}\p{Ll}+(?: \p{Lu}\p{Ll}+)*)', 1)) AS entities FROM documents")(
    lambda s, d: table(s, d, "documents").select("doc_id", M.entity_count(F.col("text")).cast("long").alias("entities"))
)
GOLD_ROWS = f"WITH {O.gold_words()} SELECT id, len(tokens) AS n, md5({joined('tokens')}) AS digest FROM gw"
gold_rows = lambda s, d: B.gold_content(pages(s, d)).select("id", F.size("tokens").cast("long").alias("n"), F.md5(F.array_join("tokens", " ")).alias("digest"))
query("m_gold_content", GOLD_ROWS)(gold_rows)
query("m_extract_gold", GOLD_ROWS)(lambda s, d: M.content_tokens(B.labelled_blocks(pages(s, d)), pages(s, d)).select("id", F.size("tokens").cast("long").alias("n"), F.md5(F.array_join("tokens", " ")).alias("digest")))
query("m_site_tagger", r"SELECT page_id, md5(split_part(split_part(html, '<article>', 2), '</article>', 1)) AS digest FROM pages WHERE regexp_matches(url, '^[a-z]+://([^/]*\.)?example\.(com|net|org)[/:]') AND contains(html, '<article>') AND contains(html, '</article>')")(
    lambda s, d: G.site_tagger(pages(s, d), s.createDataFrame([(x, "<article>", "</article>") for x in ("example.com", "example.net", "example.org")], "suffix string, start string, stop string")).select("page_id", F.md5("content").alias("digest"))
)
FOLDS = r"""src AS (SELECT page_id, regexp_replace(split_part(split_part(url, '://', 2), '/', 1), '^(www|m)\.', '') AS source FROM pages),
 per AS (SELECT source, count(*) AS n FROM src GROUP BY source),
 folds AS (SELECT source, n, ((row_number() OVER (ORDER BY -ln((('0x' || substr(md5('42|' || source), 1, 12))::BIGINT::DOUBLE + 0.5) / 281474976710656.0) / n, source) - 1) % 4)::INTEGER AS fold FROM per)"""
query("m_folds", f"WITH {FOLDS} SELECT * FROM folds")(lambda s, d: G.assign_folds(pages(s, d)))
query("m_fold_report", f"WITH {FOLDS} SELECT fold, count(*) AS sources, sum(n)::BIGINT AS pages FROM folds GROUP BY fold")(
    lambda s, d: G.assign_folds(pages(s, d)).groupBy("fold").agg(F.count(F.lit(1)).alias("sources"), F.sum("n").alias("pages"))
)
PURGE = f"""{O.gold()}, {FOLDS}, pf AS (SELECT page_id AS id, fold FROM src JOIN folds USING (source)),
 tests AS (SELECT unnest(range(4))::INTEGER AS test),
 kept AS (SELECT test, id FROM pf, tests WHERE fold <> test AND NOT EXISTS (SELECT 1 FROM gold g JOIN pf q ON q.fold = test WHERE (g.id_a = pf.id AND g.id_b = q.id) OR (g.id_b = pf.id AND g.id_a = q.id)))"""


def purged(s: SparkSession, d: str) -> DataFrame:
    p = pages(s, d)
    scored, members, _ = J.near_classes(B.gold_content(p), 0.4)
    folded = persist_table(G.page_folds(p, G.assign_folds(p)), "folds")
    return G.purge_by_class(folded, scored, members)


query("m_purge", f"WITH {PURGE} SELECT test, id FROM kept")(purged)


def trained(kind: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        rows = persist_table(B.labelled_blocks(pages(s, d), () if kind == "unmasked_crf" else H.MASKED_TAGS), "blocks")
        if kind in ("words_maxent", "forest"):
            out = (M.WordsMaxEnt() if kind == "words_maxent" else M.BlockForest()).fit(rows).transform(rows)
        else:
            seqs = M.sequences(rows)
            options = {"rich_crf": {}, "words_crf": {"features": "words"}, "rich_maxent": {"linked": False}, "unmasked_crf": {}}[kind]
            out = M.ChainCrf(**options).fit(seqs).transform(seqs)
        return rounded(out.select("page_id", "block_no", "is_content", "p_content"))

    return run


for kind in ("words_maxent", "rich_crf", "words_crf", "rich_maxent", "unmasked_crf", "forest"):
    query(f"m_{kind}")(trained(kind))
query("m_crf_marginals")(lambda s, d: trained("rich_crf")(s, d).select("page_id", "block_no", "p_content"))


def folds_of(s: SparkSession, d: str, gold: DataFrame) -> tuple[DataFrame, list[DataFrame]]:
    """(folds of pages, ids to train on for each fold), from the gold pairs; written."""
    p = pages(s, d)
    folded = persist_table(G.page_folds(p, G.assign_folds(p)), "folds")
    return folded, [persist_table(G.purge_training(folded, gold, k), "training") for k in range(4)]


def cv(kind: str, s: SparkSession, d: str) -> DataFrame:
    p = pages(s, d)
    rows = persist_table(B.labelled_blocks(p), "blocks")
    return persist_table(M.cross_val_predict(kind, rows, *folds_of(s, d, persist_table(G.gold_pairs(p), "gold"))), "predicted")


query("m_cv_predict")(lambda s, d: cv("words_maxent", s, d).select("page_id", "block_no", "is_content"))

# Shingles

for a in (1, 2, 4, 6, 10):
    query(f"m_shingles_a{a}", f"WITH {O.doc_words()}, {O.shingles('sh', 'dw', a)} SELECT id, count(*) AS n, bit_xor(sh) AS mix FROM sh GROUP BY id")(
        lambda s, d, a=a: K.shingles(doc_words(s, d), a).groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.bit_xor("sh").alias("mix"))
    )
query("m_shingles_whole", f"WITH {O.doc_words()}, s AS (SELECT id, unnest(list_distinct(CASE WHEN len(tokens) >= 8 THEN {O.shingle_list(8)} WHEN len(tokens) > 0 THEN [{O.h60("array_to_string(tokens, ' ')")}] END)) AS sh FROM dw) SELECT id, count(*) AS n, bit_xor(sh) AS mix FROM s GROUP BY id")(
    lambda s, d: K.shingles(doc_words(s, d), 8, short_doc="whole").groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.bit_xor("sh").alias("mix"))
)
CHARS = "SELECT id, unnest(list_distinct(list_transform(range(1, greatest(length(x) - 3, 1)), lambda i: " + O.h60("substr(x, i, 5)") + "))) AS sh FROM (SELECT doc_id AS id, array_to_string(" + O.tok("text") + ", '') AS x FROM documents)"
query("m_shingles_char", f"SELECT id, count(*) AS n, bit_xor(sh) AS mix FROM ({CHARS}) GROUP BY id")(lambda s, d: K.shingles(doc_words(s, d), 5, unit="char").groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.bit_xor("sh").alias("mix")))
query("m_char_sketch", f"SELECT id, sh FROM ({CHARS}) WHERE sh % 25 = 0")(lambda s, d: K.sketch(K.shingles(doc_words(s, d), 5, unit="char"), 25))
D2 = f"{O.doc_words()}, {O.shingles('sh', 'dw', 2)}"
query("m_sketch", f"WITH {D2} SELECT id, sh FROM sh WHERE sh % 25 = 0")(lambda s, d: K.sketch(K.shingles(doc_words(s, d), 2), 25))
for order in ("position", "value"):
    base = f"""WITH {O.doc_words()}, pos AS (SELECT id, unnest({O.shingle_list(2)}) AS sh, generate_subscripts({O.shingle_list(2)}, 1) AS i FROM dw),
      once AS (SELECT id, sh, min(i) AS i FROM pos WHERE sh % 5 = 0 GROUP BY id, sh), lst AS (SELECT id, list(sh::VARCHAR ORDER BY {'i' if order == 'position' else 'sh'}) AS tokens FROM once GROUP BY id)"""
    query(f"m_supershingles_{order}", f"{base}, ss AS (SELECT DISTINCT id, unnest({O.shingle_list(4)}) AS ss FROM lst) SELECT id, ss FROM ss")(lambda s, d, o=order: K.supershingles(doc_words(s, d), 2, 5, 4, o))
query("m_supershingle_pairs", f"{base}, ss AS (SELECT DISTINCT id, unnest({O.shingle_list(4)}) AS ss FROM lst) SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM ss a JOIN ss b ON a.ss = b.ss AND a.id < b.id")(
    lambda s, d: K.supershingle_pairs(persist_table(K.supershingles(doc_words(s, d), 2, 5, 4, "value"), "supershingles"))
)
query("m_df_cap", f"WITH {D2}, f AS (SELECT sh, count(*) AS n FROM sh GROUP BY sh) SELECT id, count(*) AS n FROM sh WHERE sh NOT IN (SELECT sh FROM f WHERE n >= 50) GROUP BY id")(
    lambda s, d: K.df_cap(K.shingles(doc_words(s, d), 2), 50).groupBy("id").agg(F.count(F.lit(1)).alias("n"))
)
PSH = f"{O.blocks()}, {O.page_words('pw')}, {O.shingles('sh', 'pw', 2)}"
FREQ = f"{PSH}, fr AS (SELECT sh, count(*) AS f FROM sh GROUP BY sh)"
LEFT = "SELECT id, count(*) AS n, bit_xor(sh) AS mix FROM sh JOIN fr USING (sh) WHERE {} GROUP BY id"
left_over = lambda sh: sh.groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.bit_xor("sh").alias("mix"))
query("m_freq_filter", f"WITH {FREQ}, {O.cutoff_sql('cut', 'fr', '2.5')} {LEFT.format('f < coalesce((SELECT level FROM cut), 1000000000)')}")(lambda s, d: left_over(K.freq_filter(page_sh(s, d), 2.5)))
query("m_freq_filter_floor", f"WITH {FREQ}, {O.cutoff_sql('cut', 'fr', '7.5')} {LEFT.format('f < greatest((SELECT level FROM cut), 7)')}")(lambda s, d: left_over(K.freq_filter(page_sh(s, d), 7.5, min_df=7)))
query("m_freq_filter_ties", f"WITH {FREQ}, r AS (SELECT sh, f, row_number() OVER (ORDER BY f DESC, sh) AS k, count(*) OVER () AS n FROM fr) SELECT id, count(*) AS n, bit_xor(sh) AS mix FROM sh JOIN r USING (sh) WHERE k > floor(2.5 / 100.0 * r.n) GROUP BY id")(
    lambda s, d: left_over(K.freq_filter(page_sh(s, d), 2.5, ties="hash"))
)
query("m_freq_filter_drop", f"WITH {FREQ}, r AS (SELECT f, sum(count(*)) OVER (ORDER BY f DESC) - count(*) AS before, sum(count(*)) OVER () AS n FROM fr GROUP BY f) {LEFT.format('f < (SELECT min(f) FROM r WHERE before < 2.5 / 100.0 * n)')}")(
    lambda s, d: left_over(K.freq_filter(page_sh(s, d), 2.5, ties="drop"))
)
query("m_freq_filter_mass", f"WITH {FREQ}, h AS (SELECT f, sum(f) AS m FROM fr GROUP BY f), a AS (SELECT f, sum(m) OVER (ORDER BY f DESC) AS upto, sum(m) OVER () AS total FROM h) {LEFT.format('f < coalesce((SELECT min(f) FROM a WHERE upto <= 0.075 * total), 1000000000)')}")(
    lambda s, d: left_over(K.freq_filter(page_sh(s, d), 7.5, basis="mass"))
)
query("m_freq_filter_tf", f"WITH {O.blocks()}, {O.page_words('pw')}, allsh AS (SELECT id, unnest({O.shingle_list(2)}) AS sh FROM pw), sh AS (SELECT DISTINCT id, sh FROM allsh), fr AS (SELECT sh, count(*) AS f FROM allsh GROUP BY sh), {O.cutoff_sql('cut', 'fr', '2.5')} {LEFT.format('f < coalesce((SELECT level FROM cut), 1000000000)')}")(
    lambda s, d: left_over(K.freq_filter(page_sh(s, d), 2.5, by="tf", counts=K.shingle_counts(B.page_words(pages(s, d)), 2)))
)
query("m_filters_combined", f"WITH {O.blocks()}, {O.page_words('pw', least='8')}, {O.shingles('sh', 'pw', 2)}, fr AS (SELECT sh, count(*) AS f FROM sh GROUP BY sh), {O.cutoff_sql('cut', 'fr', '2.5')} {LEFT.format('f < coalesce((SELECT level FROM cut), 1000000000)')}")(
    lambda s, d: left_over(K.freq_filter(page_sh(s, d, least=8), 2.5))
)

# Similarity

SCORES = f"WITH {PSH}, {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc"
query("m_resemblance", SCORES)(lambda s, d: rounded(S.resemblance(page_sh(s, d))))
BRUTE = f"WITH {PSH}, st AS (SELECT id, list(sh) AS s FROM sh GROUP BY id) SELECT a.id AS id_a, b.id AS id_b, round(len(list_intersect(a.s, b.s)) / (len(a.s) + len(b.s) - len(list_intersect(a.s, b.s))), 6) AS score FROM st a JOIN st b ON a.id < b.id"
query("m_resemblance_brute", f"SELECT * FROM ({BRUTE}) WHERE score > 0")(lambda s, d: rounded(S.resemblance_brute(page_sh(s, d))))
query("m_resemblance_join", f"{SCORES} WHERE score >= 0.4")(lambda s, d: rounded(near_pages(s, d, 0.4)))
query("m_resemblance_docs", f"WITH {O.doc_words()}, {O.shingles('sh', 'dw', 4)}, {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc WHERE score >= 0.3")(lambda s, d: rounded(J.near_pairs(doc_words(s, d), 0.3, 4)))
query("m_resemble_probe", f"WITH {PSH}, c AS (SELECT id, count(*) AS n FROM sh GROUP BY id) SELECT a.id AS query_id, b.id AS id, round(count(*) / (max(x.n) + max(y.n) - count(*)), 6) AS score FROM sh a JOIN sh b ON a.sh = b.sh JOIN c x ON x.id = a.id JOIN c y ON y.id = b.id WHERE a.id % 100 = 0 GROUP BY a.id, b.id")(
    lambda s, d: (lambda sh: rounded(S.resemble_to_each(sh, sh.filter("id % 100 = 0"))))(page_sh(s, d))
)
TFIDF = "tf AS (SELECT id, term, count(*) AS tf FROM (SELECT id, unnest(tokens) AS term FROM dw) GROUP BY ALL), df AS (SELECT term, count(*) AS df FROM tf GROUP BY term), w AS (SELECT id, term, tf * {} AS w FROM tf JOIN df USING (term))"
PLAIN, SMOOTH = "ln((SELECT count(*) FROM documents) / df)", "(ln((1 + (SELECT count(*) FROM documents)) / (1 + df)) + 1)"
query("m_tfidf", f"WITH {O.doc_words()}, {TFIDF.format(PLAIN)} SELECT id, term, round(w, 6) AS w FROM w")(lambda s, d: rounded(S.tfidf(doc_words(s, d))))
query("m_tfidf_smooth", f"WITH {O.doc_words()}, {TFIDF.format(SMOOTH)} SELECT id, term, round(w, 6) AS w FROM w")(lambda s, d: rounded(S.tfidf(doc_words(s, d), "smooth")))
query("m_cosine", f"WITH {O.doc_words()}, {TFIDF.format(PLAIN)}, u AS (SELECT id, term, w / sqrt(sum(w * w) OVER (PARTITION BY id)) AS u FROM w WHERE w > 0) SELECT a.id AS id_a, b.id AS id_b, round(sum(a.u * b.u), 5) AS score FROM u a JOIN u b ON a.term = b.term AND a.id < b.id GROUP BY ALL HAVING sum(a.u * b.u) >= 0.3")(
    lambda s, d: rounded(T.cosine_terms(doc_words(s, d), 0.3), 5)
)
vectors = lambda s, d: table(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("v"))
dense = lambda s, d: (lambda v: rounded(S.cosine_dense(v, v.filter("id % 100 = 0"), 0.2), 5))(vectors(s, d))
query("m_cosine_dense", "SELECT a.vec_id AS id_a, b.vec_id AS id_b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 5) AS score FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id WHERE a.vec_id % 100 = 0 AND list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) >= 0.2")(
    lambda s, d: dense(s, d)
)
raw_docs = lambda s, d: table(s, d, "documents").select(F.col("doc_id").alias("id"), "text")
query("m_exact_md5", "SELECT doc_id AS id, min(doc_id) OVER (PARTITION BY text) AS group_id FROM documents")(lambda s, d: S.exact_groups(raw_docs(s, d)))
query("m_exact_sha2", f"SELECT doc_id AS id, min(doc_id) OVER (PARTITION BY {O.tok('text')}) AS group_id FROM documents")(lambda s, d: S.exact_groups(raw_docs(s, d), "sha2", "normalized"))
query("m_norm_equal_pairs", f"WITH {O.gold_words()} SELECT id, min(id) OVER w AS class_id, count(*) OVER w - 1 AS links FROM gw WHERE len(tokens) > 0 WINDOW w AS (PARTITION BY tokens)")(lambda s, d: S.equal_classes(B.gold_content(pages(s, d))))
query("m_decide", f"{SCORES} WHERE score >= 0.35")(lambda s, d: rounded(S.decide(near_pages(s, d, 0.35), 0.35)))
query("m_decide_strict", f"{SCORES} WHERE score > 0.35")(lambda s, d: rounded(S.decide(near_pages(s, d, 0.35), 0.35, strict=True)))


def collapsed(s: SparkSession, d: str) -> DataFrame:
    reps, members = S.collapse_exact(persist_table(B.gold_content(pages(s, d)), "content"))
    reps, members = persist_table(reps, "reps"), persist_table(members, "members")
    sh = persist_table(K.shingles(reps, 2), "shingles")
    return rounded(S.expand_pairs(S.resemblance_brute(sh), checked_broadcast(members), sh.select(F.col("id").alias("rep")).distinct().join(members, "rep").select("id")))


query("m_collapse_expand", f"WITH {O.gold_words()}, {O.shingles('sh', 'gw', 2)}, {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc")(collapsed)
loose = lambda s, d: C.closure(S.resemblance_join(persist_table(K.sketch(page_sh(s, d), 5), "sketch"), 0.15), pages(s, d).select(F.col("page_id").alias("id")))
query("m_verify_clusters", f"WITH RECURSIVE {PSH}, sk AS (SELECT * FROM sh WHERE sh % 5 = 0), {O.scored('ks', 'sk')}, acc AS (SELECT * FROM ks WHERE score >= 0.15), ids AS (SELECT page_id AS id FROM pages), {O.closure('acc', 'ids', 'cl')}, {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc JOIN cl x ON x.id = id_a JOIN cl y ON y.id = id_b WHERE x.cluster_id = y.cluster_id AND score >= 0.4")(
    lambda s, d: rounded(S.verify_clusters(loose(s, d), page_sh(s, d), 0.4))
)
query("m_pair_diff", f"WITH {O.gold()}, w AS (SELECT id, list_distinct(tokens) AS t FROM gw) SELECT id_a, id_b, array_to_string(list_sort(list_filter(a.t, lambda x: NOT list_contains(b.t, x))), ' ') AS only_a, array_to_string(list_sort(list_filter(b.t, lambda x: NOT list_contains(a.t, x))), ' ') AS only_b, len(list_intersect(a.t, b.t))::INTEGER AS both_sides FROM gold JOIN w a ON a.id = id_a JOIN w b ON b.id = id_b")(
    lambda s, d: J.near_diff(B.gold_content(pages(s, d)), 0.4).select("id_a", "id_b", F.array_join("only_a", " ").alias("only_a"), F.array_join("only_b", " ").alias("only_b"), F.col("both").alias("both_sides"))
)

# Signatures

CONST = [L.constants(42, i) for i in range(64)]
MINH = "mh AS (SELECT id, [" + ", ".join(f"min(({a}::BIGINT * (sh % {L.PRIME}) + {b}) % {L.PRIME})" for a, b in CONST) + "] AS sig FROM sh GROUP BY id)"
D4 = f"{O.doc_words()}, {O.shingles('sh', 'dw', 4)}"
doc_sig = lambda s, d: persist_table(L.minhash(doc_sh(s, d)), "signatures")
query("m_minhash", f"WITH {D4}, {MINH} SELECT id, md5(array_to_string(sig, ',')) AS digest FROM mh")(lambda s, d: L.minhash(doc_sh(s, d)).select("id", F.md5(F.array_join(F.transform("sig", lambda x: x.cast("string")), ",")).alias("digest")))
NEAR = f"{O.scored('sc', 'sh')}, near AS (SELECT * FROM sc WHERE score >= 0.3)"
EST = "est AS (SELECT id_a, id_b, score, len(list_filter(list_zip(a.sig, b.sig), lambda z: z[1] = z[2])) / 64 AS estimate FROM near JOIN mh a ON a.id = id_a JOIN mh b ON b.id = id_b)"
query("m_minhash_estimate", f"WITH {D4}, {MINH}, {NEAR}, {EST} SELECT id_a, id_b, round(estimate, 6) AS estimate FROM est")(
    lambda s, d: rounded(L.minhash_estimate(doc_sig(s, d), S.resemblance_join(doc_sh(s, d), 0.3).select("id_a", "id_b")))
)
query("m_lsh_pairs", f"WITH {D4}, {MINH}, bk AS (SELECT id, k, array_to_string(sig[4 * k + 1 : 4 * k + 4], ',') AS key FROM mh, range(16) r(k)), ca AS (SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM bk a JOIN bk b ON a.k = b.k AND a.key = b.key AND a.id < b.id), {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc JOIN ca USING (id_a, id_b) WHERE score >= 0.4")(
    lambda s, d: rounded(L.lsh_pairs(doc_sig(s, d), doc_sh(s, d), 0.4))
)
SIM = "sg AS (SELECT id, " + " + ".join(f"CASE WHEN round(sum(CASE WHEN ({O.h60('term')} >> {i}) & 1 = 1 THEN w ELSE -w END), 6) > 0 THEN {1 << i}::BIGINT ELSE 0 END" for i in range(60)) + " AS bits FROM w GROUP BY id)"
query("m_simhash", f"WITH {O.doc_words()}, {TFIDF.format(SMOOTH)}, {SIM} SELECT id, bits FROM sg")(lambda s, d: L.simhash(S.tfidf(doc_words(s, d), "smooth")))
query("m_simhash_estimate", f"WITH {D4}, {TFIDF.format(SMOOTH)}, {SIM}, {NEAR} SELECT id_a, id_b, round(1 - bit_count(xor(a.bits, b.bits)) / 60, 6) AS agreement, round(cos(pi() * bit_count(xor(a.bits, b.bits)) / 60), 6) AS cosine FROM near JOIN sg a ON a.id = id_a JOIN sg b ON b.id = id_b")(
    lambda s, d: rounded(L.simhash_estimate(persist_table(L.simhash(S.tfidf(doc_words(s, d), "smooth")), "signatures"), S.resemblance_join(doc_sh(s, d), 0.3).select("id_a", "id_b")))
)
query("m_fingerprint", f"WITH {D4} SELECT id, md5(array_to_string(list_sort(list(sh))[1:8], ',')) AS print FROM sh GROUP BY id")(lambda s, d: L.fingerprint(doc_sh(s, d)))


def ml_minhash(s: SparkSession, d: str) -> DataFrame:
    """The built-in MinHash join, for comparison."""
    from pyspark.ml.feature import HashingTF, MinHashLSH

    # Written, as the optimizer may else hash the rows that the filter is to keep away.
    words = persist_table(doc_words(s, d).select("id", K.shingle_array(F.col("tokens"), 4, None).alias("s")).filter("size(s) > 0"), "shingle-lists")
    vectors = HashingTF(inputCol="s", outputCol="v", numFeatures=1 << 30, binary=True).transform(words)
    model = MinHashLSH(inputCol="v", outputCol="h", numHashTables=8, seed=42).fit(vectors)
    # Below this distance eight tables miss a pair with a chance of at most 0.2^8.
    pairs = model.approxSimilarityJoin(vectors.select("id", "v"), vectors.select("id", "v"), 0.2, "distance")
    return pairs.select(F.col("datasetA.id").alias("id_a"), F.col("datasetB.id").alias("id_b"), F.round(1 - F.col("distance"), 6).alias("score")).filter("id_a < id_b")


query("m_ml_minhash", f"WITH {D4}, {O.scored('sc', 'sh')} SELECT id_a, id_b, round(score, 6) AS score FROM sc WHERE 1 - score < 0.2")(ml_minhash)
query("m_lsh_law", f"WITH {D4}, {MINH}, {NEAR}, {EST} SELECT least(9, floor(score * 10))::BIGINT AS bin, count(*) AS pairs, round(avg(score), 6) AS mean_score, round(avg(estimate), 6) AS mean_estimate FROM est GROUP BY 1")(
    lambda s, d: rounded(L.collision_curve(doc_sig(s, d), S.resemblance_join(doc_sh(s, d), 0.3)))
)

# Clusters

PAIRS = f"{PSH}, {O.scored('sc', 'sh')}, acc AS (SELECT id_a, id_b FROM sc WHERE score >= 0.4), ids AS (SELECT page_id AS id FROM pages)"
accepted = lambda s, d: persist_table(near_pages(s, d, 0.4), "accepted")
page_ids = lambda s, d: pages(s, d).select(F.col("page_id").alias("id"))
query("m_closure", f"WITH RECURSIVE {PAIRS}, {O.closure('acc', 'ids', 'cl')} SELECT id, cluster_id FROM cl")(lambda s, d: C.closure(accepted(s, d), page_ids(s, d)))
query("m_transitivity", f"WITH {PAIRS}, b AS (SELECT id_a AS m, id_b AS x FROM acc UNION ALL SELECT id_b, id_a FROM acc) SELECT count(*) AS paths, count(*) FILTER (WHERE hit) AS closed, round(count(*) FILTER (WHERE hit) / nullif(count(*), 0), 6) AS share FROM (SELECT EXISTS (SELECT 1 FROM acc WHERE id_a = p.x AND id_b = q.x) AS hit FROM b p JOIN b q ON p.m = q.m AND p.x < q.x)")(
    lambda s, d: rounded(C.transitivity(accepted(s, d).select("id_a", "id_b")))
)
query("m_cluster_pairs", f"WITH RECURSIVE {PAIRS}, {O.closure('acc', 'ids', 'cl')} SELECT id, cluster_id AS class_id, count(*) OVER (PARTITION BY cluster_id) - 1 AS links FROM cl")(lambda s, d: S.linked_classes(C.closure(accepted(s, d), page_ids(s, d)), "cluster_id"))
query("m_keep_one", f"WITH RECURSIVE {PAIRS}, {O.closure('acc', 'ids', 'cl')} SELECT cluster_id AS id FROM cl GROUP BY 1")(lambda s, d: C.keep_one(B.page_words(pages(s, d)), C.closure(accepted(s, d), page_ids(s, d))).select("id"))
query("m_keep_longest", f"WITH RECURSIVE {PAIRS}, {O.closure('acc', 'ids', 'cl')} SELECT arg_max(id, [len(tokens), -id]) AS id FROM cl JOIN pw USING (id) GROUP BY cluster_id")(
    lambda s, d: C.longest(B.page_words(pages(s, d)).select("id", F.size("tokens").alias("n")), C.closure(J.near_links(B.page_words(pages(s, d)), 0.4), page_ids(s, d)))
)

# Measures

GOLDEN = f"{PSH}, {O.scored('sc', 'sh')}, {O.gold()}"
gold_of = lambda s, d: persist_table(G.gold_pairs(pages(s, d)), "gold")
count_of = lambda s, d: pages(s, d).agg(F.count(F.lit(1)).alias("n"))
PRF = "SELECT a AS accepted, c AS correct, g AS truth, round(c / a, 6) AS p, round(c / g, 6) AS r, round(2 * (c / a) * (c / g) / (c / a + c / g), 6) AS f FROM (SELECT (SELECT count(*) FROM sc WHERE score >= 0.4) AS a, (SELECT count(*) FROM sc JOIN gold USING (id_a, id_b) WHERE score >= 0.4) AS c, (SELECT count(*) FROM gold) AS g)"
query("m_pair_prf", f"WITH {GOLDEN} {PRF}")(lambda s, d: rounded(E.pair_prf(accepted(s, d), gold_of(s, d), 0.4)))
hist_of = lambda s, d: N.labelled_histogram(page_sh(s, d).withColumn("param", F.lit(0)), gold_of(s, d), count_of(s, d), s.range(1).select(F.lit(0).alias("param"))).drop("param")


def areas_of(s: SparkSession, d: str) -> DataFrame:
    near, members, _ = J.near_classes(B.gold_content(pages(s, d)), 0.4)
    return P.area_histogram(B.page_words(pages(s, d)), near, members)


ALL = "lab AS (SELECT coalesce(s.score, 0) AS score, g.id_a IS NOT NULL AS dup FROM pages a JOIN pages b ON a.page_id < b.page_id LEFT JOIN sc s ON s.id_a = a.page_id AND s.id_b = b.page_id LEFT JOIN gold g ON g.id_a = a.page_id AND g.id_b = b.page_id)"
query("m_roc", f"WITH {GOLDEN}, {ALL}, h AS (SELECT score, count(*) FILTER (WHERE dup) AS p, count(*) FILTER (WHERE NOT dup) AS q FROM lab GROUP BY score) SELECT round(score, 9) AS score, round(sum(p) OVER w / sum(p) OVER (), 6) AS tpr, round(sum(q) OVER w / sum(q) OVER (), 6) AS fpr FROM h WINDOW w AS (ORDER BY score DESC)")(
    lambda s, d: E.roc(hist_of(s, d)).select(F.round("score", 9).alias("score"), F.round("tpr", 6).alias("tpr"), F.round("fpr", 6).alias("fpr"))
)
query("m_au_roc", f"WITH {GOLDEN}, {ALL} SELECT round(avg(CASE WHEN x.score > y.score THEN 1.0 WHEN x.score = y.score THEN 0.5 ELSE 0 END), 6) AS auc, (SELECT count(*) FROM lab WHERE dup) AS n_pos, (SELECT count(*) FROM lab WHERE NOT dup) AS n_neg FROM (SELECT score FROM lab WHERE dup) x, (SELECT score FROM lab WHERE NOT dup) y")(
    lambda s, d: E.au_roc(areas_of(s, d)).select(F.round("auc", 6).alias("auc"), "n_pos", "n_neg")
)
AREAS = """sc AS (SELECT 'quality' AS system, quality::DOUBLE AS score, toxic = 1 AS dup FROM labels WHERE quality IS NOT NULL AND toxic IS NOT NULL
    UNION ALL SELECT 'length', n_chars::DOUBLE, toxic = 1 FROM labels JOIN documents USING (doc_id) WHERE n_chars IS NOT NULL AND toxic IS NOT NULL),
  h AS (SELECT system, score, (count(*) FILTER (WHERE dup))::DOUBLE AS p, (count(*) FILTER (WHERE NOT dup))::DOUBLE AS q FROM sc GROUP BY ALL),
  ar AS (SELECT system, p, q, p * (coalesce(sum(q) OVER (PARTITION BY system ORDER BY score ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + q / 2) AS x FROM h),
  one AS (SELECT system, sum(x) / nullif(sum(p) * sum(q), 0) AS a, sum(p) AS p, sum(q) AS q FROM ar GROUP BY system),
  se AS (SELECT system, a, sqrt((a * (1 - a) + (p - 1) * (a / (2 - a) - a ^ 2) + (q - 1) * (2 * a ^ 2 / (1 + a) - a ^ 2)) / p / q) AS se FROM one)"""


def label_areas(s: SparkSession, d: str) -> DataFrame:
    """(system, auc, se): how well the quality and the length of documents tell toxic ones."""
    marks = table(s, d, "labels").filter("toxic is not null").withColumn("pos", (F.col("toxic") == 1).cast("long")).withColumn("neg", 1 - F.col("pos"))
    quality = marks.select(F.lit("quality").alias("system"), F.col("quality").cast("double").alias("score"), "pos", "neg")
    length = marks.join(table(s, d, "documents"), "doc_id").select(F.lit("length").alias("system"), F.col("n_chars").cast("double").alias("score"), "pos", "neg")
    hist = quality.union(length).filter("score is not null").groupBy("system", "score").agg(F.sum("pos").alias("pos"), F.sum("neg").alias("neg"))
    return E.au_roc_by(hist, "system").select("system", "auc", "se")


query("m_au_roc_se", f"WITH {AREAS} SELECT system, round(a, 6) AS auc, round(se, 8) AS se FROM se")(lambda s, d: label_areas(s, d).select("system", F.round("auc", 6).alias("auc"), F.round("se", 8).alias("se")))
query("m_auc_z", f"WITH {AREAS} SELECT round((x.a - y.a) / sqrt(x.se ^ 2 + y.se ^ 2), 6) AS z FROM se x JOIN se y ON x.system = 'quality' AND y.system = 'length'")(
    lambda s, d: (lambda a: a.filter("system = 'quality'").select(F.col("auc").alias("a1"), F.col("se").alias("se1")).crossJoin(a.filter("system = 'length'").select(F.col("auc").alias("a2"), F.col("se").alias("se2"))))(persist_table(label_areas(s, d), "areas"))
    .select(F.round(E.auc_z(F.col("a1"), F.col("se1"), F.col("a2"), F.col("se2")), 6).alias("z"))
)
TRUTH = f"WITH RECURSIVE {PAIRS}, {O.gold()}, {O.closure('acc', 'ids', 'o')}, {O.closure('gold', 'ids', 't')}"
out_of = lambda s, d: persist_table(C.closure(accepted(s, d), page_ids(s, d)), "out")
truth_of = lambda s, d: persist_table(C.closure(gold_of(s, d), page_ids(s, d)), "truth")
BDOCS = "bd AS (SELECT o.id, (SELECT count(*) FROM o x JOIN t y ON x.id = y.id WHERE x.cluster_id = o.cluster_id AND y.cluster_id = t.cluster_id) AS c, (SELECT count(*) FROM o x WHERE x.cluster_id = o.cluster_id) AS n_o, (SELECT count(*) FROM t y WHERE y.cluster_id = t.cluster_id) AS n_t FROM o JOIN t ON o.id = t.id)"
query("m_b_cubed", f"{TRUTH}, {BDOCS} SELECT round(avg(c / n_o), 6) AS p, round(avg(c / n_t), 6) AS r, round(2 * avg(c / n_o) * avg(c / n_t) / (avg(c / n_o) + avg(c / n_t)), 6) AS f FROM bd")(lambda s, d: rounded(E.b_cubed(out_of(s, d), truth_of(s, d))))
query("m_b_cubed_docs", f"{TRUTH}, {BDOCS} SELECT id, round(c / n_o, 6) AS p, round(c / n_t, 6) AS r FROM bd")(lambda s, d: rounded(E.b_cubed_docs(out_of(s, d), truth_of(s, d))))
query("m_exact_clusters", f"{TRUTH}, om AS (SELECT list(id ORDER BY id) AS m FROM o GROUP BY cluster_id), tm AS (SELECT list(id ORDER BY id) AS m FROM t GROUP BY cluster_id) SELECT count(*) AS classes, count(*) FILTER (WHERE m IN (SELECT m FROM om)) AS exact, round(count(*) FILTER (WHERE m IN (SELECT m FROM om)) / count(*), 6) AS share FROM tm")(
    lambda s, d: rounded(E.exact_clusters(out_of(s, d), truth_of(s, d)))
)
LABELS = O.labels()
by_length = lambda s, d: (lambda b: (b.withColumn("is_content", F.col("n_tokens") >= 8), b))(B.labelled_blocks(pages(s, d)))
query("m_block_labels", f"WITH {LABELS} SELECT page_id, block_no, n_tokens, y AS is_content FROM lb")(lambda s, d: B.labelled_blocks(pages(s, d)).select("page_id", "block_no", "n_tokens", "is_content"))
query("m_block_prf", f"WITH {LABELS}, c AS (SELECT count(*) FILTER (WHERE n_tokens >= 8 AND y) AS k, count(*) FILTER (WHERE n_tokens >= 8) AS x, count(*) FILTER (WHERE y) AS g FROM lb) SELECT round(k / x, 6) AS p, round(k / g, 6) AS r, round(2 * (k / x) * (k / g) / (k / x + k / g), 6) AS f FROM c")(
    lambda s, d: rounded(E.block_prf(*by_length(s, d)))
)
query("m_perfect_pages", f"WITH {LABELS}, p AS (SELECT page_id, bool_and((n_tokens >= 8) = y) AS ok FROM lb GROUP BY 1) SELECT count(*) AS pages, count(*) FILTER (WHERE ok) AS perfect, round(count(*) FILTER (WHERE ok) / count(*), 6) AS share FROM p")(
    lambda s, d: rounded(E.perfect_pages(*by_length(s, d)))
)
query("m_census", f"WITH {O.gold()} SELECT (SELECT count(*) FROM pages) AS n_docs, (SELECT count(*) FROM pages a JOIN pages b ON a.page_id < b.page_id) AS n_pairs, (SELECT count(*) FROM gold) AS n_gold, (SELECT count(DISTINCT tokens) FROM gw) AS n_distinct")(
    lambda s, d: E.census(B.gold_content(pages(s, d)), gold_of(s, d))
)


def size_report(s: SparkSession, d: str) -> DataFrame:
    sh = doc_sh(s, d)
    n = lambda df, name, width: df.agg(F.count(F.lit(1)).alias("rows")).select(F.lit(name).alias("what"), "rows", (F.col("rows") * width).alias("bytes"))
    return n(sh, "shingles", 8).union(n(K.sketch(sh, 25), "sketch", 8)).union(n(K.df_cap(sh, 50), "df_cap", 8)).union(n(sh.select("id").distinct(), "minhash", 512)).union(n(sh.select("id").distinct(), "sign_bits", 8))


query("m_size_report", f"WITH {D4}, f AS (SELECT sh, count(*) AS n FROM sh GROUP BY sh), r AS (SELECT 'shingles' AS what, count(*) AS rows, 8 AS w FROM sh UNION ALL SELECT 'sketch', count(*), 8 FROM sh WHERE sh % 25 = 0 UNION ALL SELECT 'df_cap', count(*), 8 FROM sh JOIN f USING (sh) WHERE n < 50 UNION ALL SELECT 'minhash', count(DISTINCT id), 512 FROM sh UNION ALL SELECT 'sign_bits', count(DISTINCT id), 8 FROM sh) SELECT what, rows, rows * w AS bytes FROM r")(size_report)


def sketch_error(s: SparkSession, d: str) -> DataFrame:
    sh = page_sh(s, d)
    full, part = S.resemblance(sh), S.resemblance(K.sketch(sh, 5)).select("id_a", "id_b", F.col("score").alias("part"))
    return full.join(part, ["id_a", "id_b"], "left").agg(F.count(F.lit(1)).alias("pairs"), F.round(F.avg(F.abs(F.col("score") - F.coalesce("part", F.lit(0.0)))), 6).alias("mean_error"))


query("m_sketch_error", f"WITH {PSH}, sk AS (SELECT * FROM sh WHERE sh % 5 = 0), {O.scored('sc', 'sh')}, {O.scored('ks', 'sk')} SELECT count(*) AS pairs, round(avg(abs(sc.score - coalesce(ks.score, 0))), 6) AS mean_error FROM sc LEFT JOIN ks USING (id_a, id_b)")(sketch_error)


def work_report(s: SparkSession, d: str) -> DataFrame:
    """How many pairs each way of scoring looks at."""
    return P.work_counts(B.page_words(pages(s, d)), 0.4)


query("m_work_report", f"""WITH {PSH}, df AS (SELECT sh, count(*) AS df FROM sh GROUP BY sh), nn AS (SELECT id, count(*) AS n FROM sh GROUP BY id),
  hd AS (SELECT id, sh, n FROM (SELECT id, sh, n, df, row_number() OVER (PARTITION BY id ORDER BY df, sh) AS r FROM sh JOIN df USING (sh) JOIN nn USING (id)) WHERE r <= n - ceil(0.4 * n - 1e-9) + 1 AND df > 1),
  {O.scored('sc', 'sh')} SELECT 'sharing' AS step, count(*) AS pairs FROM sc UNION ALL SELECT 'accepted', count(*) FROM sc WHERE score >= 0.4
  UNION ALL SELECT 'prefix_candidates', count(*) FROM (SELECT DISTINCT a.id, b.id AS other FROM hd a JOIN hd b ON a.sh = b.sh AND a.id < b.id AND a.n >= 0.4 * b.n - 1e-9 AND b.n >= 0.4 * a.n - 1e-9)""")(work_report)

# Reference standard

query("m_gold_identical", f"WITH {O.gold_words()} SELECT a.id AS id_a, b.id AS id_b, 'identical' AS kind FROM gw a JOIN gw b ON a.tokens = b.tokens AND a.id < b.id WHERE len(a.tokens) > 0")(lambda s, d: G.gold_identical(B.gold_content(pages(s, d))))
TITLES = rf"t AS (SELECT page_id AS id, array_to_string({O.tok(r'''trim(regexp_extract(html, '(?is)<title>(.*?)</title>', 1))''')}, ' ') AS t FROM pages)"
titles_of = lambda s, d: B.page_meta(pages(s, d)).select(F.col("page_id").alias("id"), "title")
query("m_title_candidates", f"WITH {TITLES} SELECT id, min(id) OVER w AS class_id, count(*) OVER w - 1 AS links FROM t WHERE t <> '' WINDOW w AS (PARTITION BY t)")(lambda s, d: G.title_classes(titles_of(s, d)))
ASCII_TITLES = f"WITH {TITLES}, u AS (SELECT DISTINCT regexp_replace(t, '[^ -~]', '', 'g') AS t FROM t), v AS (SELECT t FROM u WHERE t <> '')"
query("m_title_candidates_edit", f"{ASCII_TITLES} SELECT a.t AS title_a, b.t AS title_b, levenshtein(a.t, b.t)::INTEGER AS edits FROM v a JOIN v b ON a.t < b.t WHERE levenshtein(a.t, b.t) <= 5")(
    # Without letters beyond ASCII, which the other engine counts by bytes.
    lambda s, d: G.similar_forms(titles_of(s, d).select(F.regexp_replace(X.normalize(F.col("title")), "[^ -~]", "").alias("t")))
)
query("m_shingle_candidates", f"WITH {TITLES}, {O.gold_words()}, {O.shingles('sh', 'gw', 2)}, {O.scored('sc', 'sh')} SELECT id_a, id_b FROM sc JOIN t a ON a.id = id_a JOIN t b ON b.id = id_b WHERE score >= 0.05 AND (a.t <> b.t OR a.t = '')")(
    lambda s, d: G.untitled_candidates(B.gold_content(pages(s, d)), titles_of(s, d))
)
query("m_gold_near")(lambda s, d: (lambda ref: ref.filter("kind = 'near'"))(G.reference_standard(pages(s, d))))
def propagated(s: SparkSession, d: str) -> DataFrame:
    """Near pairs of one of each class of equal articles, by resemblance, extended to all copies, and the copies themselves."""
    content = persist_table(B.gold_content(pages(s, d)), "content")
    reps, members = S.collapse_exact(content)
    near = J.near_pairs(reps, 0.4).select("id_a", "id_b", F.lit("near").alias("kind"))
    same = G.gold_identical(content.filter("size(tokens) > 1"))  # of one word there is no shingle
    return G.propagate(near, persist_table(members, "members")).union(same).select("id_a", "id_b", "kind")


query("m_gold_propagate", f"WITH {O.gold()} SELECT id_a, id_b, CASE WHEN x.tokens = y.tokens THEN 'identical' ELSE 'near' END AS kind FROM gold JOIN gw x ON x.id = id_a JOIN gw y ON y.id = id_b")(propagated)
query("m_gold_agreement", f"WITH {O.gold()}, same AS (SELECT a.id AS id_a, b.id AS id_b FROM gw a JOIN gw b ON a.tokens = b.tokens AND a.id < b.id WHERE len(a.tokens) > 0) SELECT count(*) FILTER (WHERE x.id_a IS NOT NULL AND y.id_a IS NOT NULL) AS both_judges, count(*) FILTER (WHERE y.id_a IS NULL) AS only_a, count(*) FILTER (WHERE x.id_a IS NULL) AS only_b FROM same x FULL JOIN gold y ON x.id_a = y.id_a AND x.id_b = y.id_b")(
    lambda s, d: G.agreement(G.gold_identical(B.gold_content(pages(s, d))), gold_of(s, d)).withColumnRenamed("both", "both_judges")
)
query("m_judges")(lambda s, d: G.judges(pages(s, d)))
query("m_gold_pairs", f"WITH {O.gold()} SELECT id_a, id_b FROM gold")(lambda s, d: G.gold_pairs(pages(s, d)))
query("m_reduce_sources", f"WITH {FOLDS} SELECT page_id FROM src JOIN per USING (source) WHERE n >= 5")(lambda s, d: G.reduce_sources(pages(s, d), 5).select("page_id"))


def flagship(spark: SparkSession, sf: str) -> DataFrame:
    """Pages in clusters of near copies: blocks of 5 words or more, shingles of 2, resemblance of 0.4 or more."""
    p = pages(spark, sf)
    pairs = J.near_pairs(B.page_words(p, "strip_only", 5), 0.4)
    clusters = C.closure(pairs, p.select(F.col("page_id").alias("id")))
    size = clusters.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size")).filter("size > 1")
    return clusters.join(size, "cluster_id").join(B.page_meta(p).select(F.col("page_id").alias("id"), "source", "title"), "id").select("id", "cluster_id", "size", "source", "title")


query("q_flagship", f"WITH RECURSIVE {O.blocks()}, {O.page_words('pw', least='5')}, {O.shingles('sh', 'pw', 2)}, {O.scored('sc', 'sh')}, acc AS (SELECT * FROM sc WHERE score >= 0.4), ids AS (SELECT page_id AS id FROM pages), {O.closure('acc', 'ids', 'cl')}, m AS ({META}) SELECT id, cluster_id, n AS size, source, title FROM cl JOIN (SELECT cluster_id, count(*) AS n FROM cl GROUP BY 1) USING (cluster_id) JOIN m ON m.page_id = id WHERE n > 1")(flagship)
