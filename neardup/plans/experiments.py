"""The experiment workloads over the given tables.

A sweep is one plan: its shingles carry a parameter column, pairs are scored within each
value of it, and areas come out by value. Results are rounded to 6 digits.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession, Window as W, functions as F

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
from neardup.operators import shingle as K
from neardup.operators import similarity as S
from neardup.operators import sweep_tiles as R
from neardup.operators import tiles as T
from neardup.plans import oracles as O
from neardup.plans.methods import FOLDS, PLAIN, PURGE, TFIDF, count_of, cv, doc_sh, doc_words, folds_of, gold_of, page_ids, page_sh, pages, rounded
from neardup.session import at_once, checked_broadcast, persist_table, release, table

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def union(frames: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, frames)


def with_param(df: DataFrame, value) -> DataFrame:
    return df.select(F.lit(value).alias("param"), *df.columns)


def swept(s: SparkSession, d: str, sh: DataFrame, values: list, gold: DataFrame | None = None, ids: DataFrame | None = None) -> DataFrame:
    """(param, auc, se) for every value; pairs without a score count at 0. ``ids`` and ``gold`` may narrow the documents down."""
    hist = sweep_histogram(s, d, sh, values, gold, ids)
    return rounded(E.au_roc_by(hist).select("param", "auc", "se"))


def sweep_histogram(s: SparkSession, d: str, sh: DataFrame, values: list, gold: DataFrame | None = None, ids: DataFrame | None = None) -> DataFrame:
    v = s.createDataFrame([(x,) for x in values], ["param"]).select(F.col("param").cast(sh.schema["param"].dataType))
    own = sh if ids is None else sh.join(ids, "id", "left_semi")
    n = count_of(s, d) if ids is None else ids.agg(F.count(F.lit(1)).alias("n"))
    return N.labelled_histogram(persist_table(own.select("param", "id", "sh"), "sweep"), gold_of(s, d) if gold is None else gold, n, v)


def grid_sql(words: str, alpha: str, params: str, freq: str = "", how: str = "strip_only") -> str:
    """Areas by value: ``words`` gives gwds(param, id, tokens), ``params`` pr(param)."""
    filtered = "sh AS (SELECT * FROM sh0)" if not freq else f"fr AS (SELECT param, sh, count(*) AS f FROM sh0 GROUP BY ALL), {freq}"
    return f"""WITH {O.blocks(how=how)}, pr AS ({params}), {words}, sh0 AS (SELECT DISTINCT param, id, unnest({O.shingle_list(alpha)}) AS sh FROM gwds), {filtered},
      {O.scored('sc', 'sh', 'param, ')}, {O.gold()}, {O.auc('sc', 'pr')} SELECT param, auc, se FROM result"""


BY_BLOCK = """gwds AS (SELECT param, page_id AS id, flatten(list(tokens ORDER BY block_no)) AS tokens FROM blocks, pr WHERE n_tokens >= param GROUP BY ALL)"""
ALL_WORDS = """gwds AS (SELECT param, page_id AS id, flatten(list(tokens ORDER BY block_no)) AS tokens FROM blocks, pr GROUP BY ALL)"""
CUT = """ch AS (SELECT param, f, count(*) AS n FROM fr GROUP BY ALL), ca AS (SELECT param, f, sum(n) OVER (PARTITION BY param ORDER BY f DESC) AS upto, sum(n) OVER (PARTITION BY param) AS total FROM ch),
  lv AS (SELECT param, min(f) AS level FROM ca WHERE upto <= param / 100.0 * total GROUP BY param),
  sh AS (SELECT s.* FROM sh0 s JOIN fr USING (param, sh) LEFT JOIN lv USING (param) WHERE f < coalesce(level, 1000000000))"""


def block_sweep(s: SparkSession, d: str, alpha: int, how: str = "strip_only") -> DataFrame:
    """(param, id, sh): shingles of the words in blocks of at least param words, 1 to 20."""
    found = persist_table(B.blocks(pages(s, d), how), "blocks")
    kept = found.select("*", F.explode(F.sequence(F.lit(1), F.least("n_tokens", F.lit(20)))).alias("param"))
    ordered = F.flatten(F.transform(F.array_sort(F.collect_list(F.struct("block_no", "tokens"))), lambda b: b["tokens"]))
    words = kept.groupBy("param", F.col("page_id").alias("id")).agg(ordered.alias("tokens"))
    return words.select("param", "id", F.explode(K.shingle_array(F.col("tokens"), alpha)).alias("sh"))


def fig3(how: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        """Area against the least words of a block, 1 to 20; shingles of 6."""
        return swept(s, d, block_sweep(s, d, 6, how), list(range(1, 21)))

    return run


def frequency_sweep(s: SparkSession, d: str, sh: DataFrame, values: list[float]) -> DataFrame:
    grid = K.freq_filter_grid(persist_table(with_param(sh, 0), "shingles"), values)
    return swept(s, d, grid.select(F.col("percent").alias("param"), "id", "sh"), values)


STEPS = [0.0, 2.5, 5.0, 7.5, 10.0]
LENGTHS = list(range(1, 11))


def lengths(s: SparkSession, d: str, words: DataFrame, gold: DataFrame | None = None, ids: DataFrame | None = None) -> DataFrame:
    """Area against the length of shingles, 1 to 10."""
    words = persist_table(words, "words")
    return swept(s, d, union([with_param(K.shingles(words, a), a) for a in LENGTHS]), LENGTHS, gold, ids)


def lengths_sql(words: str) -> str:
    return f"WITH {words}, pr AS (SELECT unnest(range(1, 11))::INTEGER AS param), sh AS (" + " UNION ALL ".join(f"SELECT DISTINCT {a}::INTEGER AS param, id, unnest({O.shingle_list(a)}) AS sh FROM pw" for a in LENGTHS) + f"), {O.scored('sc', 'sh', 'param, ')}, {O.gold()}, {O.auc('sc', 'pr')} SELECT param, auc, se FROM result"


for suffix, how in (("", "strip_only"), ("_whole", "whole_page")):
    query(f"w_fig3{suffix}", grid_sql(BY_BLOCK, "6", "SELECT unnest(range(1, 21))::INTEGER AS param", how=how))(fig3(how))
    query(f"w_fig4{suffix}", grid_sql(ALL_WORDS, "6", f"SELECT unnest({STEPS})::DOUBLE AS param", CUT, how=how))(lambda s, d, how=how: frequency_sweep(s, d, page_sh(s, d, 6, how), STEPS))
    query(f"w_fig5{suffix}", lengths_sql(f"{O.blocks(how=how)}, {O.page_words('pw')}"))(lambda s, d, how=how: lengths(s, d, B.page_words(pages(s, d), how)))
# The control: the same articles as plain text.
query("w_fig5_plain", lengths_sql(O.gold_words("pw")))(lambda s, d: lengths(s, d, B.gold_content(pages(s, d))))


def extracted(s: SparkSession, d: str, how: str) -> DataFrame:
    if how == "gold_content":
        return B.gold_content(pages(s, d))
    if how in ("words_maxent", "rich_crf"):
        return M.content_tokens(cv(how, s, d), pages(s, d))
    return B.page_words(pages(s, d), how)


def table1(modes: list[str]):
    def run(s: SparkSession, d: str) -> DataFrame:
        """Area for each way to extract content; shingles of 2."""
        return swept(s, d, union([with_param(K.shingles(extracted(s, d, m), 2), m) for m in modes]), modes).withColumnRenamed("param", "system")

    return run


def named_sql(parts: dict[str, str], before: str) -> str:
    """Areas of systems: ``parts`` has (id, sh) of each, ``before`` the CTEs that they use."""
    rows = " UNION ALL ".join(f"SELECT '{k}' AS param, id, sh FROM ({x})" for k, x in parts.items())
    names = ", ".join(f"('{k}')" for k in parts)
    return f"WITH {before}, pr AS (SELECT * FROM (VALUES {names}) v(param)), sh AS ({rows}), {O.scored('sc', 'sh', 'param, ')}, {O.gold('gold')}, {O.auc('sc', 'pr')} SELECT param AS system, auc, se FROM result"


FORMS = f"{O.blocks()}, {O.blocks('wblocks', how='whole_page')}"
set_sql = lambda words: f"SELECT DISTINCT id, unnest({O.shingle_list(2)}) AS sh FROM {words}"
query("w_table1")(table1(["strip_only", "words_maxent", "rich_crf", "gold_content"]))
query("w_table1_unlearned", named_sql({"strip_only": set_sql("pw"), "gold_content": set_sql("gw0")}, f"{O.blocks()}, {O.page_words('pw')}, {O.gold_words('gw0')}"))(table1(["strip_only", "gold_content"]))

TABLE2 = [("whole none", "whole_page", 1, 0.0), ("whole block 5", "whole_page", 5, 0.0), ("whole 7.5%", "whole_page", 1, 7.5), ("strip none", "strip_only", 1, 0.0), ("strip 7.5%", "strip_only", 1, 7.5), ("strip 5% block 12", "strip_only", 12, 5.0)]


def filtered_sql(rows: list[tuple[str, str, int, float]], min_df: int = 0) -> tuple[dict[str, str], str]:
    """(id, sh) of each setting (name, how, least, percent), and the CTEs for it."""
    parts, before = {}, [FORMS]
    for i, (name, how, least, percent) in enumerate(rows):
        source = "wblocks" if how == "whole_page" else "blocks"
        before.append(f"{O.page_words(f'pw{i}', source, str(least))}, sh{i} AS ({set_sql(f'pw{i}')}), fr{i} AS (SELECT sh, count(*) AS f FROM sh{i} GROUP BY sh), {O.cutoff_sql(f'cut{i}', f'fr{i}', str(percent))}")
        parts[name] = f"SELECT id, sh FROM sh{i} JOIN fr{i} USING (sh) WHERE f < coalesce((SELECT CASE WHEN level IS NOT NULL THEN greatest(level, {min_df}) END FROM cut{i}), 1000000000)"
    return parts, ", ".join(before)


@query("w_table2", named_sql(*filtered_sql(TABLE2)))
def table2(s: SparkSession, d: str) -> DataFrame:
    """Area for combinations of filters; shingles of 2."""
    rows = [with_param(K.freq_filter(page_sh(s, d, 2, how, least), pct), name) for name, how, least, pct in TABLE2]
    return swept(s, d, union(rows), [r[0] for r in TABLE2]).withColumnRenamed("param", "system")


def prf_row(s: SparkSession, system: str, t: float, accepted: DataFrame, gold: DataFrame, ids: DataFrame) -> DataFrame:
    """Pair and cluster figures of a system from the pairs it accepts at a threshold."""
    pair = E.pair_prf(accepted, gold, t).select(*[F.col(c).alias(f"pair_{c}") for c in "prf"])
    out = C.closure(S.decide(accepted, t).select("id_a", "id_b"), ids)
    b3 = E.b_cubed(out, C.closure(gold, ids)).select(*[F.col(c).alias(f"cluster_{c}") for c in "prf"])
    return rounded(pair.crossJoin(b3).select(F.lit(system).alias("system"), F.lit(t).alias("t"), "*"))


def halved(s: SparkSession, d: str, gold: DataFrame) -> DataFrame:
    """(id, part, cluster_id) of all pages, from the gold pairs; written."""
    classes = persist_table(C.closure(gold, page_ids(s, d)), "classes")
    return persist_table(G.dev_eval_split(classes).join(classes, "id"), "half")


def inside(scored: DataFrame, ids: DataFrame) -> DataFrame:
    return scored.join(ids.withColumnRenamed("id", "id_a"), "id_a", "left_semi").join(ids.withColumnRenamed("id", "id_b"), "id_b", "left_semi")


def best_threshold(hist: DataFrame, step: float = 0.05) -> DataFrame:
    """(param, t, f): of each value the threshold with the best F, the smallest of equal ones, from (param, score, pos, neg)."""
    h = hist.groupBy("param", F.floor(F.col("score") / step + 1e-9).alias("bin")).agg(F.sum(F.col("pos") + F.col("neg")).alias("n"), F.sum("pos").alias("c"))
    down = W.partitionBy("param").orderBy(F.col("bin").desc()).rowsBetween(W.unboundedPreceding, 0)  # at most 21 bins
    upto = h.select("param", "bin", F.sum("n").over(down).alias("a"), F.sum("c").over(down).alias("c"), F.sum("c").over(W.partitionBy("param")).alias("g"))
    f = upto.filter("bin > 0").withColumn("f", 2 * F.col("c") / (F.col("a") + F.col("g")))
    best = f.withColumn("r", F.row_number().over(W.partitionBy("param").orderBy(F.round("f", 9).desc(), "bin"))).filter("r = 1")
    return best.select("param", F.round(F.col("bin") * step, 6).alias("t"), F.round("f", 6).alias("f"))


HALVES = f"""ids AS (SELECT page_id AS id FROM pages), {O.gold()}, {O.closure('gold', 'ids', 'gcl')}, gz AS (SELECT cluster_id, count(*) AS n FROM gcl GROUP BY 1), {G.DEAL_SQL.format('gz')},
  halves AS (SELECT id, part FROM gcl JOIN dealt USING (cluster_id))"""
CUTS = [0.0, 2.5, 5.0, 7.5, 10.0]


LEASTS = list(range(1, 21))


def sweep_docs(s: SparkSession, d: str, halves: DataFrame) -> DataFrame:
    """(id, dev, s): the texts of each page's blocks. No shuffle of texts but to tiles."""
    texts = F.transform(H.block_structs(H.prepared(F.col("html"), "strip_only")), lambda b: F.array_join(b["tokens"], " "))
    return with_half(pages(s, d).select(F.col("page_id").alias("id"), F.filter(texts, lambda t: t != "").alias("s")), halves)


def with_half(docs: DataFrame, halves: DataFrame) -> DataFrame:
    return docs.join(halves.select("id", (F.col("part") == "dev").alias("dev")), "id")


def step_histogram(tiles: DataFrame, filters: int, leasts: int, params: list[tuple], gold: DataFrame) -> DataFrame:
    """(param, score, pos, neg) of the pairs of the development half that reach the first step, from (param, filter, place of the least size); scores are the steps' ends. Written."""
    counts = R.counts_by_step(tiles.filter("dev"), filters, leasts, gold)
    named = tiles.sparkSession.createDataFrame(params, ["param", "i", "k"])
    return persist_table(counts.join(F.broadcast(named), ["i", "k"]).select("param", (F.col("bin") * R.STEP).alias("score"), F.col("c").alias("pos"), (F.col("n") - F.col("c")).alias("neg")), "histogram")


def tuned_tiles(s: SparkSession, d: str, cuts: list[float], halves: DataFrame, gold: DataFrame) -> tuple[DataFrame, list[int], DataFrame]:
    """(tiles of both halves, which filter each cutoff is, written (least, percent, t, f)): every least block of 1 to 20 words under every cutoff; no shingle of fewer than 7 pages is cut."""
    tiles, kinds = R.without_frequent(R.packed(sweep_docs(s, d, halves), LEASTS), LEASTS, cuts, 7)
    params = [(least * 1000 + round(10 * pct), i, k) for k, least in enumerate(LEASTS) for pct, i in zip(cuts, kinds)]
    best = best_threshold(step_histogram(tiles, len(set(kinds)), len(LEASTS), params, gold))
    return tiles, kinds, persist_table(best.select(F.floor(F.col("param") / 1000).cast("int").alias("least"), (F.pmod("param", F.lit(1000)) / 10).alias("percent"), "t", "f"), "tuned")


BEST_SQL = """bins AS (SELECT param, floor(score / 0.05 + 1e-9) AS bin, count(*) AS n, count(g.id_a) AS c FROM dsc LEFT JOIN dgold g USING (id_a, id_b) GROUP BY ALL),
  acc AS (SELECT param, bin, sum(n) OVER w AS a, sum(c) OVER w AS c, (SELECT count(*) FROM dgold) AS g FROM bins WINDOW w AS (PARTITION BY param ORDER BY bin DESC)),
  best AS (SELECT param, bin, 2 * c / (a + g) AS f, row_number() OVER (PARTITION BY param ORDER BY round(2 * c / (a + g), 9) DESC, bin) AS r FROM acc WHERE bin > 0)"""
DEV = "dgold AS (SELECT g.* FROM gold g JOIN halves x ON x.id = id_a AND x.part = 'dev' JOIN halves y ON y.id = id_b AND y.part = 'dev')"


@query("w_tune", f"""WITH RECURSIVE {O.blocks()}, pr AS (SELECT unnest(range(1, 21))::INTEGER AS least), gwds AS (SELECT least, page_id AS id, flatten(list(tokens ORDER BY block_no)) AS tokens FROM blocks, pr WHERE n_tokens >= least GROUP BY ALL),
  sh0 AS (SELECT DISTINCT least, id, unnest({O.shingle_list(2)}) AS sh FROM gwds), fr AS (SELECT least, sh, count(*) AS f FROM sh0 GROUP BY ALL), {O.cutoff_sql('none', 'fr', '0.0', 'least')},
  ca AS (SELECT least, f, sum(n) OVER (PARTITION BY least ORDER BY f DESC) AS upto, sum(n) OVER (PARTITION BY least) AS total FROM (SELECT least, f, count(*) AS n FROM fr GROUP BY ALL)),
  lv AS (SELECT least, pct, greatest(min(f) FILTER (WHERE upto <= pct / 100.0 * total), 7) AS level, min(f) FILTER (WHERE upto <= pct / 100.0 * total) AS any_cut FROM ca, (SELECT unnest({CUTS})::DOUBLE AS pct) GROUP BY ALL),
  {HALVES}, {DEV}, sh AS (SELECT least * 1000 + round(pct * 10)::INTEGER AS param, id, sh FROM sh0 JOIN fr USING (least, sh) JOIN lv USING (least) JOIN halves USING (id) WHERE part = 'dev' AND (any_cut IS NULL OR f < level)),
  {O.scored('dsc', 'sh', 'param, ')}, {BEST_SQL} SELECT (param // 1000)::INTEGER AS least, (param % 1000) / 10 AS percent, round(bin * 0.05, 6) AS t, round(f, 6) AS f FROM best WHERE r = 1""")
def tune(s: SparkSession, d: str, cuts: list[float] = CUTS) -> DataFrame:
    """Best threshold on the development half for each least block of 1 to 20 and each cutoff."""
    gold = gold_of(s, d)
    return tuned_tiles(s, d, cuts, halved(s, d, gold), gold)[2]


def best_setting(tuned: DataFrame, only: str) -> tuple[int, float, float]:
    """(least, percent, t) of the best F among settings that fulfil ``only``; the smallest of equal ones."""
    r = tuned.filter(only).orderBy(F.col("f").desc(), "least", "percent").first()  # one row
    return (int(r["least"]), float(r["percent"]), float(r["t"])) if r else (1, 0.0, 0.4)


@query("w_table3")
def table3(s: SparkSession, d: str) -> DataFrame:
    """Seven systems: filters and thresholds chosen on the development half, reported on the other.

    Gold pairs, classes and folds are made once, two systems beside each other, and figures of all of them together.
    """
    labelled = persist_table(M.sequences(B.labelled_blocks(pages(s, d))), "sequences", compression="zstd")
    contents = labelled.select(F.col("page_id").alias("id"), F.expr("array_join(flatten(transform(filter(blocks, b -> b.is_content), b -> b.tokens)), ' ')").alias("t"))
    articles = contents.filter("t <> ''").select("id", F.split("t", " ").alias("tokens"))
    release(s)
    gold = persist_table(J.near_pairs(articles, 0.4).select("id_a", "id_b"), "gold")
    halves, folds = at_once(lambda: halved(s, d, gold), lambda: folds_of(s, d, gold))
    release(s)
    ids = halves.filter("part = 'eval'").select("id", "cluster_id")

    def filtered() -> tuple[list[tuple], DataFrame]:
        tiles, kinds, tuned = tuned_tiles(s, d, CUTS, halves, gold)
        release(s)
        chosen = [(name, *best_setting(tuned, only)) for name, only in (("strip cutoff", "least = 1"), ("strip block", "percent = 0"), ("strip cutoff block", "true"))]
        asked = [(name, kinds[CUTS.index(pct)], LEASTS.index(least), t) for name, least, pct, t in chosen]
        return [(name, t, least, pct) for name, least, pct, t in chosen], persist_table(R.reaching(tiles.filter("not dev"), len(set(kinds)), len(LEASTS), asked), "accepted")

    def extracted_by(m: str) -> tuple[list[tuple], DataFrame]:
        found = contents if m == "gold_content" else M.content_tokens(M.cross_val_predict(m, labelled, *folds), pages(s, d)).select("id", F.array_join("tokens", " ").alias("t"))
        tiles = R.packed(with_half(found.select("id", F.expr("filter(array(t), x -> x <> '')").alias("s")), halves), [1])
        best = best_threshold(step_histogram(tiles, 1, 1, [(m, 0, 0)], gold)).first()  # one row
        t = float(best["t"]) if best else 0.4
        release(s)
        return [(m, t, 1, 0.0)], persist_table(R.reaching(tiles.filter("not dev"), 1, 1, [(m, 0, 0, t)]), "accepted")

    def equal() -> tuple[list[tuple], DataFrame]:
        return [("norm_equal", 1.0, 1, 0.0)], persist_table(inside(S.norm_equal_pairs(articles), ids.select("id")).select(F.lit("norm_equal").alias("system"), "id_a", "id_b", "score"), "accepted")

    parts = at_once(filtered, *[lambda m=m: extracted_by(m) for m in ("words_maxent", "rich_crf", "gold_content")], equal)
    systems = s.createDataFrame([r for rows, _ in parts for r in rows], "system string, t double, least int, percent double")
    accepted = persist_table(union([x for _, x in parts]), "accepted")
    release(s)
    # Systems' pages are told apart by name, so that one closure has the classes of all.
    named = lambda c: F.struct("system", F.col(c).alias("id")).alias(c)
    out = C.closure(accepted.select(named("id_a"), named("id_b")), systems.crossJoin(ids).select(named("id")))
    figures = E.prf_by(accepted, inside(gold, ids.select("id")), out.select("id.system", "id.id", "cluster_id"), ids, systems)
    return rounded(systems.join(figures, "system").select("system", "t", *[f"{k}_{c}" for k in ("pair", "cluster") for c in "prf"], "least", "percent"))


@query("w_extraction")
def extraction(s: SparkSession, d: str) -> DataFrame:
    """Block and page accuracy of the classifiers, four folds."""
    out = []
    for m in ("words_maxent", "rich_crf"):
        p = cv(m, s, d)
        truth = p.select("page_id", "block_no", F.col("truth").alias("is_content"))
        out.append(rounded(E.block_prf(p, truth).crossJoin(E.perfect_pages(p, truth).select(F.col("share").alias("perfect"))).select(F.lit(m).alias("system"), "*")))
    return union(out)


@query("w_gold_census")
def gold_census(s: SparkSession, d: str) -> DataFrame:
    """Distinct articles and pairs by kind, as the two passes find them."""
    kinds = G.reference_standard(pages(s, d)).groupBy("kind").agg(F.count(F.lit(1)).alias("n"))
    distinct = B.gold_content(pages(s, d)).agg(F.countDistinct(F.md5(F.array_join("tokens", " "))).alias("n")).select(F.lit("distinct").alias("kind"), "n")
    return kinds.unionByName(distinct)


@query("w_harvest", rf"""WITH {O.blocks()}, {O.page_words('pw')}, tf AS (SELECT id, term, count(*) AS tf FROM (SELECT id, unnest(tokens) AS term FROM pw) GROUP BY ALL), df AS (SELECT term, ln((SELECT count(*) FROM pages) / count(*)) AS idf FROM tf GROUP BY term),
  q AS (SELECT DISTINCT page_id AS query, unnest({O.tok("regexp_extract(html, '(?is)<title>(.*?)</title>', 1)")}) AS term FROM pages), sc AS (SELECT query, id, round(sum(tf * idf), 6) AS score FROM q JOIN tf USING (term) JOIN df USING (term) GROUP BY query, id)
  SELECT query, id, r AS rank FROM (SELECT query, id, row_number() OVER (PARTITION BY query ORDER BY score DESC, id) AS r FROM sc) WHERE r <= 10""")
def harvest(s: SparkSession, d: str) -> DataFrame:
    """Each title as a query: the ten pages with the largest weight of its words."""
    words = persist_table(S.tfidf(B.page_words(pages(s, d))), "weights")
    ask = B.page_meta(pages(s, d)).select(F.col("page_id").alias("query"), F.explode(F.array_distinct(X.tokens(F.col("title")))).alias("term"))
    scored = ask.join(words, "term").groupBy("query", "id").agg(F.round(F.sum("w"), 6).alias("score"))
    return scored.withColumn("rank", F.row_number().over(W.partitionBy("query").orderBy(F.col("score").desc(), "id"))).filter("rank <= 10").select("query", "id", "rank")


@query("w_folds", f"WITH {PURGE} SELECT test, count(*) FILTER (WHERE pf.fold <> test) AS candidates, count(kept.id) AS training FROM tests CROSS JOIN pf LEFT JOIN kept USING (test, id) GROUP BY test")
def folds(s: SparkSession, d: str) -> DataFrame:
    p = pages(s, d)
    gold, folded = gold_of(s, d), persist_table(G.page_folds(p, G.assign_folds(p)), "folds")
    rows = [folded.filter(F.col("fold") != k).agg(F.count(F.lit(1)).alias("candidates")).crossJoin(G.purge_training(folded, gold, k).agg(F.count(F.lit(1)).alias("training"))).select(F.lit(k).alias("test"), "*") for k in range(4)]
    return union(rows)


@query("w_split", f"WITH RECURSIVE {HALVES} SELECT id, part FROM halves")
def split(s: SparkSession, d: str) -> DataFrame:
    return G.dev_eval_split(C.closure(gold_of(s, d), page_ids(s, d)))


FORM_SETS = f"{FORMS}, {O.page_words('pws')}, {O.page_words('pww', 'wblocks')}, {O.gold()}, ss AS ({set_sql('pws')}), ws AS ({set_sql('pww')}), ps AS ({set_sql('gw')}), {O.scored('s1', 'ps')}, {O.scored('s2', 'ss')}, {O.scored('s3', 'ws')}"


@query("w_plain_vs_web", O.prf({k: (f"SELECT id_a, id_b FROM {x} WHERE score >= 0.4", 0.4) for k, x in (("plain", "s1"), ("strip_only", "s2"), ("whole_page", "s3"))}, FORM_SETS))
def plain_vs_web(s: SparkSession, d: str) -> DataFrame:
    """The same articles as plain text, as whole pages and without scripts, at one threshold."""
    gold = gold_of(s, d)
    forms = {"plain": B.gold_content(pages(s, d)), "strip_only": B.page_words(pages(s, d)), "whole_page": B.page_words(pages(s, d), "whole_page")}
    return union([prf_row(s, k, 0.4, persist_table(S.resemblance_join(persist_table(K.shingles(w, 2), "sh"), 0.4), "accepted"), gold, page_ids(s, d)) for k, w in forms.items()])


@query("w_norm_equal", O.prf({"norm_equal": ("SELECT a.id AS id_a, b.id AS id_b FROM gw a JOIN gw b ON a.tokens = b.tokens AND a.id < b.id WHERE len(a.tokens) > 0", 1.0)}, O.gold()))
def norm_equal(s: SparkSession, d: str) -> DataFrame:
    return prf_row(s, "norm_equal", 1.0, persist_table(S.norm_equal_pairs(B.gold_content(pages(s, d))), "equal"), gold_of(s, d), page_ids(s, d))


D4 = f"{O.doc_words()}, {O.shingles('sh', 'dw', 4)}, {O.scored('sc', 'sh')}, truth AS (SELECT id_a, id_b FROM sc WHERE score >= 0.4)"
RECALL = "round((SELECT count(*) FROM truth JOIN ({}) USING (id_a, id_b)) / greatest((SELECT count(*) FROM truth), 1), 6) AS recall"
SUPER = f"""pos AS (SELECT id, unnest({O.shingle_list(4)}) AS sh, FROM dw), once AS (SELECT DISTINCT id, sh FROM pos WHERE sh % 5 = 0), lst AS (SELECT id, list(sh::VARCHAR ORDER BY sh) AS tokens FROM once GROUP BY id), ss AS (SELECT DISTINCT id, unnest({O.shingle_list(4)}) AS sh FROM lst)"""


@query("w_reductions", f"""WITH {D4}, f AS (SELECT sh, count(*) AS n FROM sh GROUP BY sh), r1 AS (SELECT * FROM sh WHERE sh % 5 = 0), r2 AS (SELECT * FROM sh WHERE sh % 25 = 0), r3 AS (SELECT id, sh FROM sh JOIN f USING (sh) WHERE n < 50), {SUPER},
  {O.scored('c1', 'r1')}, {O.scored('c2', 'r2')}, {O.scored('c3', 'r3')}
  SELECT 'none' AS reduction, (SELECT count(*) FROM sh) AS size, {RECALL.format('SELECT * FROM truth')} """ + "".join(f"UNION ALL SELECT '{n}', (SELECT count(*) FROM r{i}), {RECALL.format(f'SELECT id_a, id_b FROM c{i} WHERE score >= 0.4')} " for i, n in ((1, "sketch 5"), (2, "sketch 25"), (3, "df cap 50"))) + f"UNION ALL SELECT 'supershingles', (SELECT count(*) FROM ss), {RECALL.format('SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM ss a JOIN ss b ON a.sh = b.sh AND a.id < b.id')}")
def reductions(s: SparkSession, d: str) -> DataFrame:
    """Size and recall of what resemblance 0.4 finds after each reduction, on plain documents."""
    words = persist_table(doc_words(s, d), "words")
    sh = persist_table(K.shingles(words, 4), "shingles")
    truth = persist_table(S.resemblance_join(sh, 0.4).select("id_a", "id_b"), "truth")
    n_truth = truth.count()

    def row(name: str, kept: DataFrame, pairs: DataFrame) -> DataFrame:
        return kept.agg(F.count(F.lit(1)).alias("size")).crossJoin(pairs.join(truth, ["id_a", "id_b"]).agg(F.round(F.count(F.lit(1)) / F.lit(max(n_truth, 1)), 6).alias("recall"))).select(F.lit(name).alias("reduction"), "*")

    out = [row("none", sh, truth)]
    for name, part in (("sketch 5", K.sketch(sh, 5)), ("sketch 25", K.sketch(sh, 25)), ("df cap 50", K.df_cap(sh, 50))):
        part = persist_table(part, "part")
        out.append(row(name, part, S.resemblance_join(part, 0.4)))
    ss = persist_table(K.supershingles(words, 4, 5, 4, "value"), "supershingles")
    return union([*out, row("supershingles", ss.withColumnRenamed("ss", "sh"), K.supershingle_pairs(ss))])


@query("w_cosine_vs_resemblance", f"""WITH {D4}, {TFIDF.format(PLAIN)}, u AS (SELECT id, term, w / sqrt(sum(w * w) OVER (PARTITION BY id)) AS u FROM w WHERE w > 0),
  co AS (SELECT a.id AS id_a, b.id AS id_b, sum(a.u * b.u) AS cosine FROM u a JOIN u b ON a.term = b.term AND a.id < b.id GROUP BY ALL HAVING sum(a.u * b.u) >= 0.3)
  SELECT count(x.score) AS resemblance_pairs, count(co.cosine) AS cosine_pairs, count(*) FILTER (WHERE x.score IS NOT NULL AND co.cosine IS NOT NULL) AS both_pairs, round(corr(x.score, co.cosine), 4) AS correlation FROM (SELECT * FROM sc WHERE score >= 0.3) x FULL JOIN co USING (id_a, id_b)""")
def cosine_vs_resemblance(s: SparkSession, d: str) -> DataFrame:
    sh = persist_table(J.near_pairs(doc_words(s, d), 0.3, 4), "near")
    co = T.cosine_terms(doc_words(s, d), 0.3).withColumnRenamed("score", "cosine")
    # The many cosine pairs only meet the few others and are counted where they are made.
    both = co.join(checked_broadcast(sh), ["id_a", "id_b"], "left")
    found = both.agg(F.count("cosine").alias("cosine_pairs"), F.count("score").alias("both_pairs"), F.corr("score", "cosine").alias("correlation"))
    return rounded(sh.agg(F.count("score").alias("resemblance_pairs")).crossJoin(found), 4)


BANDS = ((16, 4), (32, 3))
MINH96 = "mh AS (SELECT id, [" + ", ".join(f"min(({a}::BIGINT * (sh % {L.PRIME}) + {b}) % {L.PRIME})" for a, b in (L.constants(42, i) for i in range(96))) + "] AS sig FROM sh GROUP BY id)"


def band_sql(bands: int, width: int) -> str:
    return f"SELECT DISTINCT a.id AS id_a, b.id AS id_b FROM (SELECT id, k, sig[{width} * k + 1 : {width} * k + {width}] AS key FROM mh, range({bands}) r(k)) a JOIN (SELECT id, k, sig[{width} * k + 1 : {width} * k + {width}] AS key FROM mh, range({bands}) r(k)) b ON a.k = b.k AND a.key = b.key AND a.id < b.id"


@query("w_lsh", f"WITH {D4}, {MINH96} " + " UNION ALL ".join(f"SELECT '{n}x{w}' AS bands, {RECALL.format(band_sql(n, w))}, {8 * n * w}::INTEGER AS bytes" for n, w in BANDS))
def lsh(s: SparkSession, d: str) -> DataFrame:
    """Recall and bytes of banded signatures against exact resemblance 0.4."""
    sh = doc_sh(s, d)
    truth = persist_table(S.resemblance_join(sh, 0.4).select("id_a", "id_b"), "truth")
    sig = persist_table(L.minhash(sh, 96), "signatures")
    n = max(truth.count(), 1)
    rows = []
    for bands, width in BANDS:
        found = L.lsh_pairs(sig, sh, 0.4, bands, width)
        rows.append(found.join(truth, ["id_a", "id_b"]).agg(F.round(F.count(F.lit(1)) / F.lit(n), 6).alias("recall")).select(F.lit(f"{bands}x{width}").alias("bands"), "recall", F.lit(8 * bands * width).alias("bytes")))
    return union(rows)


PLANES = [[1 if int(h[i], 16) & 1 else -1 for i in range(32)] + [1 if int(h[i], 16) & 2 else -1 for i in range(32)] for h in (L.digest(f"plane:{k}") for k in range(64))]


@query("w_lsh_vectors", f"""WITH v AS (SELECT vec_id AS id, embedding::DOUBLE[] AS v FROM embeddings), p AS (SELECT unnest({PLANES})::DOUBLE[] AS p, unnest(range({len(PLANES)})) AS k),
  b AS (SELECT id, list(CASE WHEN round(list_dot_product(v, p), 6) > 0 THEN 1 ELSE 0 END ORDER BY k) AS b FROM v, p GROUP BY id),
  q AS (SELECT x.id AS id_a, y.id AS id_b, list_cosine_similarity(x.v, y.v) AS score, len(list_filter(list_zip(s.b, t.b), lambda z: z[1] = z[2])) / 64 AS agree FROM v x JOIN v y ON x.id <> y.id JOIN b s ON s.id = x.id JOIN b t ON t.id = y.id WHERE x.id % 100 = 0 AND list_cosine_similarity(x.v, y.v) >= 0.2)
  SELECT count(*) AS pairs, round(avg(abs(cos(pi() * (1 - agree)) - score)), 4) AS mean_error, round(avg((agree >= 0.5)::INTEGER), 4) AS recall, 8::INTEGER AS bytes FROM q""")
def lsh_vectors(s: SparkSession, d: str) -> DataFrame:
    """Sign projection of vectors: 64 planes of signs; error of the estimated cosine, and how many similar pairs agree on half of the bits."""
    v = persist_table(table(s, d, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("v")), "vectors")
    bits = persist_table(v.select("id", L.sign_bits(F.col("v"), PLANES).alias("bits")), "signs")
    pairs = S.cosine_dense(v, v.filter("id % 100 = 0"), 0.2)
    agree = 1 - F.bit_count(F.col("x.bits").bitwiseXOR(F.col("y.bits"))) / F.lit(64)
    both = pairs.join(bits.alias("x"), F.col("id_a") == F.col("x.id")).join(bits.alias("y"), F.col("id_b") == F.col("y.id")).select("score", agree.alias("agree"))
    return both.agg(
        F.count(F.lit(1)).alias("pairs"), F.round(F.avg(F.abs(F.cos(F.lit(3.141592653589793) * (1 - F.col("agree"))) - F.col("score"))), 4).alias("mean_error"),
        F.round(F.avg((F.col("agree") >= 0.5).cast("int")), 4).alias("recall"), F.lit(8).alias("bytes"),
    )


@query("w_multilingual")
def multilingual(s: SparkSession, d: str) -> DataFrame:
    """Pairs at 0.4 by language, for word shingles, sketched character shingles, and shingles over words of a segmenter that cuts ideographs apart."""
    docs, lang = table(s, d, "documents"), table(s, d, "documents").select(F.col("doc_id").alias("id"), "lang")
    cut = docs.select(F.col("doc_id").alias("id"), X.tokens(F.col("text"), mode="han").alias("tokens"))
    # A set of kept hashes is a text of one shingle a word.
    chars = K.char_sketch(docs.select(F.col("doc_id").alias("id"), X.unsegmented(F.col("text")).alias("t")), 8, 5)
    kinds = {"words": (doc_words(s, d), 2), "characters": (chars, 1), "segmented": (cut, 2)}
    return union([J.pairs_by(df, lang, "lang", 0.4, a).select(F.lit(k).alias("unit"), "lang", "pairs") for k, (df, a) in kinds.items()])


@query("w_verify", f"""WITH RECURSIVE {O.blocks()}, {O.page_words('pw')}, {O.shingles('sh', 'pw', 2)}, {O.gold()}, sk AS (SELECT * FROM sh WHERE sh % 5 = 0), {O.scored('ks', 'sk')}, acc AS (SELECT * FROM ks WHERE score >= 0.15), ids AS (SELECT page_id AS id FROM pages), {O.closure('acc', 'ids', 'cl')},
  {O.scored('sc', 'sh')}, cp AS (SELECT a.id AS id_a, b.id AS id_b FROM cl a JOIN cl b ON a.cluster_id = b.cluster_id AND a.id < b.id), vp AS (SELECT id_a, id_b FROM cp JOIN sc USING (id_a, id_b) WHERE score >= 0.4),
  z AS (SELECT 'clusters' AS step, (SELECT count(*) FROM cp) AS a, (SELECT count(*) FROM cp JOIN gold USING (id_a, id_b)) AS c UNION ALL SELECT 'verified', (SELECT count(*) FROM vp), (SELECT count(*) FROM vp JOIN gold USING (id_a, id_b))), g AS (SELECT count(*) AS g FROM gold)
  SELECT step, round(c / nullif(a, 0), 6) AS p, round(c / nullif(g, 0), 6) AS r, round(2 * (c / nullif(a, 0)) * (c / nullif(g, 0)) / nullif(c / nullif(a, 0) + c / nullif(g, 0), 0), 6) AS f FROM z, g""")
def verify(s: SparkSession, d: str) -> DataFrame:
    """Precision of loose clusters before and after their pairs are scored again."""
    gold, sh = gold_of(s, d), page_sh(s, d)
    clusters = persist_table(C.closure(S.resemblance_join(persist_table(K.sketch(sh, 5), "sketch"), 0.15), page_ids(s, d)), "loose")
    before, after = C.cluster_pairs(clusters).withColumn("score", F.lit(1.0)), S.verify_clusters(clusters, sh, 0.4)
    return union([rounded(E.pair_prf(x, gold, 0.0001)).select(F.lit(k).alias("step"), "p", "r", "f") for k, x in (("clusters", before), ("verified", after))])


def with_chrome(s: SparkSession, d: str, k: int) -> DataFrame:
    """(id, tokens): pages with ``k`` fixed passages of their site, half in front and half behind."""
    passages = table(s, d, "benchmark").filter("text is not null")
    n = passages.count()
    item = F.pmod(F.conv(F.substring(F.md5(F.concat("source", F.col("i").cast("string"))), 1, 12), 16, 10).cast("long"), F.lit(n))
    sites = B.page_meta(pages(s, d)).select("source").distinct().select("source", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("i")).withColumn("nth", item)
    numbered = passages.select((F.row_number().over(W.orderBy("item_id")) - 1).cast("long").alias("nth"), X.tokens(F.col("text")).alias("t"))
    chrome = sites.join(checked_broadcast(persist_table(numbered, "passages")), "nth").groupBy("source").agg(F.array_sort(F.collect_list(F.struct("i", "t"))).alias("c"))
    words = B.page_words(pages(s, d)).join(B.page_meta(pages(s, d)).select(F.col("page_id").alias("id"), "source"), "id").join(chrome, "source")
    part = lambda lo, hi: F.flatten(F.transform(F.filter("c", lambda x: (x["i"] >= lo) & (x["i"] < hi)), lambda x: x["t"]))
    return words.select("id", F.concat(part(0, k // 2), F.col("tokens"), part(k // 2, k)).alias("tokens"))


CHROME_STEPS = [0.0, 1.0, 2.5, 5.0]
CHROME_CTE = rf"""{O.blocks()}, {O.page_words('pw')}, src AS (SELECT page_id AS id, regexp_replace(regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1), '^(www|m)\.', '') AS source FROM pages),
  bn AS (SELECT row_number() OVER (ORDER BY item_id) - 1 AS nth, {O.tok('text')} AS t FROM benchmark WHERE text IS NOT NULL), cp AS (SELECT source, i, t FROM (SELECT DISTINCT source FROM src), range(8) r(i) JOIN bn ON nth = ('0x' || substr(md5(source || i::VARCHAR), 1, 12))::BIGINT % (SELECT count(*) FROM bn)),
  hd AS (SELECT source, flatten(list(t ORDER BY i) FILTER (WHERE i < 4)) AS f, flatten(list(t ORDER BY i) FILTER (WHERE i >= 4)) AS l FROM cp GROUP BY source), cw AS (SELECT id, f || tokens || l AS tokens FROM pw JOIN src USING (id) JOIN hd USING (source))"""


@query("w_chrome", f"WITH {CHROME_CTE}, pr AS (SELECT unnest({CHROME_STEPS})::DOUBLE AS param), sh0 AS (SELECT DISTINCT param, id, unnest({O.shingle_list(2)}) AS sh FROM cw, pr), fr AS (SELECT param, sh, count(*) AS f FROM sh0 GROUP BY ALL), {CUT}, {O.scored('sc', 'sh', 'param, ')}, {O.gold()}, {O.auc('sc', 'pr')} SELECT param, auc, se FROM result")
def chrome(s: SparkSession, d: str) -> DataFrame:
    """Area against the cutoff when pages carry their site's boilerplate."""
    sh = persist_table(K.shingles(with_chrome(s, d, 8), 2), "shingles")
    return frequency_sweep(s, d, sh, CHROME_STEPS)


@query("w_quality", f"WITH RECURSIVE {D4}, ids AS (SELECT doc_id AS id FROM documents), {O.closure('truth', 'ids', 'cl')}, z AS (SELECT id, count(*) OVER (PARTITION BY cluster_id) AS n FROM cl) SELECT quality, count(*) AS docs, count(*) FILTER (WHERE n > 1) AS duplicated FROM z JOIN labels ON id = doc_id GROUP BY quality")
def quality(s: SparkSession, d: str) -> DataFrame:
    """Share of documents in clusters by quality label."""
    clusters = C.closure(S.resemblance_join(doc_sh(s, d), 0.4), doc_words(s, d).select("id"))
    size = clusters.join(clusters.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("n")), "cluster_id")
    return size.join(table(s, d, "labels"), size.id == F.col("doc_id")).groupBy("quality").agg(F.count(F.lit(1)).alias("docs"), F.count_if(F.col("n") > 1).alias("duplicated"))


query("w_benchmark_overlap", f"WITH b AS (SELECT DISTINCT item_id, unnest({O.shingle_list(8, 'w')}) AS sh FROM (SELECT item_id, {O.tok('text')} AS w FROM benchmark)), c AS (SELECT DISTINCT doc_id, unnest({O.shingle_list(8, 'w')}) AS sh FROM (SELECT doc_id, {O.tok('text')} AS w FROM documents)) SELECT item_id, doc_id, count(*) AS shared FROM b JOIN c USING (sh) GROUP BY ALL")(
    lambda s, d: K.shingles(table(s, d, "benchmark").select(F.col("item_id").alias("id"), X.tokens(F.col("text")).alias("tokens")), 8).withColumnRenamed("id", "item_id").join(K.shingles(doc_words(s, d), 8).withColumnRenamed("id", "doc_id"), "sh").groupBy("item_id", "doc_id").agg(F.count(F.lit(1)).alias("shared"))
)
TURNS = f"tw AS (SELECT row_number() OVER (ORDER BY conv_id, turn) AS id, conv_id, turn, {O.tok('text')} AS tokens FROM conversations), ts AS (SELECT DISTINCT conv_id, turn, unnest(CASE WHEN len(tokens) >= 3 THEN {O.shingle_list(3)} WHEN len(tokens) > 0 THEN [{O.h60("array_to_string(tokens, ' ')")}] END) AS sh FROM tw)"


@query("w_conversations", f"""WITH {TURNS}, st AS (SELECT conv_id, turn, list(sh ORDER BY sh) AS s FROM ts GROUP BY ALL), rep AS (SELECT s, min([conv_id, turn]) AS r, count(*) AS copies FROM st GROUP BY s),
  rs AS (SELECT r AS id, unnest(s) AS sh FROM rep), {O.scored('sc', 'rs')}, lk AS (SELECT id_a AS id FROM sc WHERE score >= 0.8 UNION ALL SELECT id_b FROM sc WHERE score >= 0.8)
  SELECT r[1] AS conv_id, r[2] AS turn, copies, (SELECT count(*) FROM lk WHERE lk.id = rep.r) AS links FROM rep""")
def conversations(s: SparkSession, d: str) -> DataFrame:
    """Near-duplicate turns: the first of each class of turns with equal shingles of 3, how many there are, and how many other classes reach 0.8."""
    t = table(s, d, "conversations").select("conv_id", "turn", X.tokens(F.col("text")).alias("tokens"))
    sets = t.select("conv_id", "turn", F.array_sort(K.shingle_array(F.col("tokens"), 3, short_doc="whole")).alias("s")).filter("size(s) > 0")
    reps = persist_table(sets.groupBy("s").agg(F.min(F.struct("conv_id", "turn")).alias("id"), F.count(F.lit(1)).alias("copies")), "turn-classes")
    pairs = S.resemblance_join(persist_table(reps.select("id", F.explode("s").alias("sh")), "shingles"), 0.8)
    links = pairs.select(F.col("id_a").alias("id")).union(pairs.select("id_b")).groupBy("id").agg(F.count(F.lit(1)).alias("links"))
    return reps.select("id", "copies").join(links, "id", "left").select("id.conv_id", "id.turn", "copies", F.coalesce("links", F.lit(0)).cast("long").alias("links"))
