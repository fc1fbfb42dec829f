"""DuckDB SQL that says what the plans must give, put together from parts. The parts follow
definitions (arrays, brute force, recursive queries), not the plans."""

from __future__ import annotations

from neardup.functions.html import INLINE_TAGS
from neardup.functions.text import ENTITIES

WORDS = r"[\p{L}\p{N}]+"


def tok(x: str) -> str:
    return rf"regexp_extract_all(lower({x}), '{WORDS}')"


def sub(x: str, pattern: str, by: str) -> str:
    return f"regexp_replace({x}, '{pattern}', {by}, 'g')"


def unescape(x: str) -> str:
    for e, c in ENTITIES:
        c = c.replace("'", "''")
        x = f"replace({x}, '{e}', '{c}')"
    return x


def markup(how: str = "strip_only", inline: list[str] = INLINE_TAGS) -> str:
    x = sub("coalesce(html, '')", r"(?s)<!--.*?-->", "''")
    if how == "strip_only":
        x = sub(sub(x, r"(?is)<script\b.*?</script\s*>", "'<hr>'"), r"(?is)<style\b.*?</style\s*>", "'<hr>'")
    if "a" in inline:
        x = sub(sub(x, r"(?i)<a(\s[^>]*)?/?>", "chr(57344)"), r"(?i)</a\s*>", "chr(57345)")
    return sub(x, rf"(?i)</?({'|'.join(t for t in inline if t != 'a')})(\s[^>]*)?/?>", "''")


def piece_words(x: str) -> str:
    return tok(unescape(f"replace(replace({x}, chr(57344), ''), chr(57345), '')"))


def blocks(name: str = "blocks", how: str = "strip_only", inline: list[str] = INLINE_TAGS, source: str = "pages") -> str:
    """CTEs that end in ``name`` (page_id, block_no, tokens, n_tokens, piece, tag_before, tag_after)."""
    tag = "lower(regexp_extract({}, '^<\\s*(/?[A-Za-z!][A-Za-z0-9]*)', 1))"
    return f"""
    {name}_m AS (SELECT page_id, {markup(how, inline)} AS m FROM {source}),
    {name}_p AS (SELECT page_id, unnest(regexp_split_to_array(m, '<[^>]*>')) AS piece, generate_subscripts(regexp_split_to_array(m, '<[^>]*>'), 1) AS i, regexp_extract_all(m, '<[^>]*>') AS tags FROM {name}_m),
    {name}_t AS (SELECT page_id, i, piece, tags, {piece_words('piece')} AS tokens FROM {name}_p),
    {name} AS (SELECT page_id, (row_number() OVER (PARTITION BY page_id ORDER BY i) - 1)::INTEGER AS block_no, tokens, len(tokens)::INTEGER AS n_tokens, piece,
      coalesce({tag.format('tags[i - 1]')}, '') AS tag_before, coalesce({tag.format('tags[i]')}, '') AS tag_after FROM {name}_t WHERE len(tokens) > 0)"""


def page_words(name: str, blocks_name: str = "blocks", least: str = "1") -> str:
    return f"""{name} AS (SELECT p.page_id AS id, coalesce(t.tokens, []::VARCHAR[]) AS tokens FROM pages p LEFT JOIN
      (SELECT page_id, flatten(list(tokens ORDER BY block_no)) AS tokens FROM {blocks_name} WHERE n_tokens >= {least} GROUP BY page_id) t USING (page_id))"""


def gold_words(name: str = "gw") -> str:
    """Article words, taken from the documents that the pages show."""
    return rf"""{name} AS (SELECT page_id AS id, {tok('d.text')} AS tokens FROM pages JOIN documents d ON d.doc_id = regexp_extract(url, '^[a-z]+://[^/]+/[a-z]{{2}}/(\d+)', 1)::BIGINT)"""


def doc_words(name: str = "dw") -> str:
    return f"{name} AS (SELECT doc_id AS id, {tok('text')} AS tokens FROM documents)"


def h60(x: str) -> str:
    return f"('0x' || substr(md5({x}), 1, 15))::BIGINT"


def shingle_list(alpha: int | str, tokens: str = "tokens", hashed: bool = True) -> str:
    s = f"array_to_string({tokens}[i : i + {alpha} - 1], ' ')"
    return f"list_transform(range(1, greatest(len({tokens}) - {alpha} + 2, 1)), lambda i: {h60(s) if hashed else s})"


def shingles(name: str, words: str, alpha: int | str = 2, hashed: bool = True, keys: str = "id") -> str:
    return f"{name} AS (SELECT DISTINCT {keys}, unnest({shingle_list(alpha, hashed=hashed)}) AS sh FROM {words})"


def scored(name: str, sh: str, keys: str = "") -> str:
    """All pairs that share a shingle; ``keys``: further columns that must agree, with a comma behind."""
    k = [x.strip() for x in keys.split(",") if x.strip()]
    on = "".join(f" AND a.{x} = b.{x}" for x in k)
    pick = "".join(f"a.{x}, " for x in k)
    return f"""{name}_n AS (SELECT {keys} id, count(*) AS n FROM {sh} GROUP BY ALL),
    {name}_c AS (SELECT {pick} a.id AS id_a, b.id AS id_b, count(*) AS c FROM {sh} a JOIN {sh} b ON a.sh = b.sh AND a.id < b.id{on} GROUP BY ALL),
    {name} AS (SELECT {''.join(f'c.{x}, ' for x in k)} id_a, id_b, c.c / (x.n + y.n - c.c) AS score FROM {name}_c c
      JOIN {name}_n x ON x.id = c.id_a{''.join(f' AND x.{f} = c.{f}' for f in k)} JOIN {name}_n y ON y.id = c.id_b{''.join(f' AND y.{f} = c.{f}' for f in k)})"""


def gold(name: str = "gold", t: float = 0.4) -> str:
    """Gold pairs by holding the article sets against each other."""
    return f"""{gold_words('gw')},
    gs AS (SELECT id, list_distinct({shingle_list(2, hashed=False)}) AS s FROM gw),
    {name} AS (SELECT a.id AS id_a, b.id AS id_b FROM gs a JOIN gs b ON a.id < b.id WHERE len(a.s) > 0 AND len(b.s) > 0
      AND len(list_intersect(a.s, b.s)) / (len(a.s) + len(b.s) - len(list_intersect(a.s, b.s))) >= {t})"""


def auc(scores: str, params: str, gold_name: str = "gold", key: str = "param", ids: str = "pages", digits: int = 6) -> str:
    """CTEs that end in ``result`` (key, auc, se): every pair of ids has a score, 0 where none was made."""
    return f"""
    allp AS (SELECT p.{key}, a.page_id AS id_a, b.page_id AS id_b FROM (SELECT DISTINCT {key} FROM {params}) p, {ids} a JOIN {ids} b ON a.page_id < b.page_id),
    lab AS (SELECT x.{key}, coalesce(s.score, 0) AS score, g.id_a IS NOT NULL AS dup FROM allp x
      LEFT JOIN {scores} s ON s.{key} = x.{key} AND s.id_a = x.id_a AND s.id_b = x.id_b LEFT JOIN {gold_name} g ON g.id_a = x.id_a AND g.id_b = x.id_b),
    hist AS (SELECT {key}, score, count(*) FILTER (WHERE dup) AS p, count(*) FILTER (WHERE NOT dup) AS q FROM lab GROUP BY ALL),
    area AS (SELECT {key}, p * (coalesce(sum(q) OVER (PARTITION BY {key} ORDER BY score ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) + q / 2) AS x, p, q FROM hist),
    one AS (SELECT {key}, sum(x) / nullif(sum(p)::DOUBLE * sum(q), 0) AS a, sum(p)::DOUBLE AS p, sum(q)::DOUBLE AS q FROM area GROUP BY {key}),
    result AS (SELECT {key}, round(a, {digits}) AS auc, round(sqrt((a * (1 - a) + (p - 1) * (a / (2 - a) - a * a) + (q - 1) * (2 * a * a / (1 + a) - a * a)) / (p * q)), {digits}) AS se FROM one)"""


def cutoff_sql(name: str, freq: str, percent: str, key: str = "") -> str:
    """``name`` (key, level): frequencies from level on go, whole levels only. ``freq`` (key, sh, f)."""
    k = f"{key}, " if key else ""
    part = f"PARTITION BY {key}" if key else ""
    return f"""{name}_h AS (SELECT {k} f, count(*) AS n FROM {freq} GROUP BY ALL),
    {name}_a AS (SELECT {k} f, sum(n) OVER ({part} ORDER BY f DESC) AS upto, sum(n) OVER ({part}) AS total FROM {name}_h),
    {name} AS (SELECT {k} min(f) AS level FROM {name}_a WHERE upto <= {percent} / 100.0 * total GROUP BY ALL)"""


CLOSURE = """
    reach(id, root) AS (SELECT id, id FROM ids UNION SELECT r.id, e.b FROM reach r JOIN both_ways e ON e.a = r.root)"""


def closure(pairs: str, ids: str, name: str) -> str:
    """``name`` (id, cluster_id) by walking all pairs; needs WITH RECURSIVE."""
    return f"""{name}_e AS (SELECT id_a AS a, id_b AS b FROM {pairs} UNION SELECT id_b, id_a FROM {pairs}),
    {name}_r(id, seen) AS (SELECT id, id FROM {ids} UNION SELECT r.id, e.b FROM {name}_r r JOIN {name}_e e ON e.a = r.seen),
    {name} AS (SELECT id, min(seen) AS cluster_id FROM {name}_r GROUP BY id)"""


def prf(systems: dict[str, tuple[str, float]], before: str, gold_name: str = "gold", ids: str = "SELECT page_id AS id FROM pages") -> str:
    """Pair and cluster figures of systems: (SQL of the accepted pairs, threshold that is printed) of each; ``before``: their CTEs and those of the gold pairs."""
    ctes, rows = [f"{before}, ids AS ({ids}), {closure(gold_name, 'ids', 'tr')}"], []
    ratio = lambda a, b: f"{a} / nullif({b}, 0)"
    for i, (name, (accepted, t)) in enumerate(systems.items()):
        ctes.append(f"""acc{i} AS ({accepted}), {closure(f'acc{i}', 'ids', f'o{i}')},
          bd{i} AS (SELECT count(*) OVER (PARTITION BY o.cluster_id, t.cluster_id) AS c, count(*) OVER (PARTITION BY o.cluster_id) AS n_o, count(*) OVER (PARTITION BY t.cluster_id) AS n_t FROM o{i} o JOIN tr t USING (id)),
          f{i} AS (SELECT {ratio('c', 'a')} AS p, {ratio('c', 'g')} AS r, bp, br FROM (SELECT (SELECT count(*) FROM acc{i}) AS a, (SELECT count(*) FROM acc{i} JOIN {gold_name} USING (id_a, id_b)) AS c, (SELECT count(*) FROM {gold_name}) AS g, (SELECT avg(c / n_o) FROM bd{i}) AS bp, (SELECT avg(c / n_t) FROM bd{i}) AS br))""")
        rows.append(f"SELECT '{name}' AS system, {t}::DOUBLE AS t, round(p, 6) AS pair_p, round(r, 6) AS pair_r, round({ratio('2 * p * r', 'p + r')}, 6) AS pair_f, round(bp, 6) AS cluster_p, round(br, 6) AS cluster_r, round({ratio('2 * bp * br', 'bp + br')}, 6) AS cluster_f FROM f{i}")
    return f"WITH RECURSIVE {', '.join(ctes)} {' UNION ALL '.join(rows)}"


#: A page's fold by its host, for training in groups.
FOLD_OF = r"('0x' || substr(md5(regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1)), 1, 8))::BIGINT % 4"


def labels(name: str = "lb") -> str:
    """CTEs that end in ``name`` (page_id, block_no, n_tokens, y): a block is content if its number is among those of the article behind the heading."""
    before = "(SELECT page_id, split_part(html, '<article>', 1) || '<p>' || coalesce(regexp_extract(split_part(split_part(html, '<article>', 2), '</article>', 1), '(?is)^.*?</h1>'), '') AS html FROM pages)"
    body = "(SELECT page_id, regexp_replace(split_part(split_part(html, '<article>', 2), '</article>', 1), '(?is)^.*?</h1>', '') AS html FROM pages)"
    return f"""{blocks()}, {blocks('head', source=before)}, {blocks('ab', source=body)},
  {name} AS (SELECT b.page_id, b.block_no, b.n_tokens, b.block_no >= coalesce(h.n, 0) AND b.block_no < coalesce(h.n, 0) + coalesce(a.n, 0) AS y FROM blocks b
    LEFT JOIN (SELECT page_id, count(*) AS n FROM head GROUP BY 1) h USING (page_id) LEFT JOIN (SELECT page_id, count(*) AS n FROM ab GROUP BY 1) a USING (page_id))"""
