"""DuckDB SQL of the engine queries, put together from shared table expressions."""

from __future__ import annotations

TAU, RHO, K = 0.8, 1.1, 3
EPS = "1e-12"
SPLIT = r"list_filter(regexp_split_to_array(lower({}), '[^\p{{L}}\p{{N}}]+'), lambda w: w <> '')"


def dims_sql(n: int) -> str:
    if n == 1:
        return "[greatest(len(tokens), 1)]"
    one = "greatest(len(list_filter(tokens, lambda w: CAST('0x' || substr(md5(w), 1, 8) AS BIGINT) % {n} = {d})), 1)"
    return "[" + ", ".join(one.format(n=n, d=d) for d in range(n)) + "]"


def grams_sql(tokens: str = "tokens") -> str:
    """Set of 3-grams with two pads, hashed."""
    return (
        f"list_distinct(list_transform(range(len({tokens})), lambda i: hash({tokens}[i + 1] || ' ' || coalesce({tokens}[i + 2], '_') || ' ' || coalesce({tokens}[i + 3], '_'))))"
    )


def pairs_sql(sh: str, where: str = "TRUE") -> str:
    return f"""SELECT lo_id, hi_id, c / (x.m + y.m - c) AS sim FROM (
      SELECT a.page_id AS lo_id, b.page_id AS hi_id, count(*) AS c FROM {sh} a JOIN {sh} b ON a.s = b.s AND a.page_id < b.page_id GROUP BY 1, 2) t
      JOIN {sh}_n x ON x.page_id = lo_id JOIN {sh}_n y ON y.page_id = hi_id
      WHERE c / (x.m + y.m - c) >= {TAU} - {EPS} AND {where}"""


#: Pages of a pair have the same language.
LANGS_AGREE = "(SELECT any_value(lang) FROM documents WHERE doc_id = lo_id) IS NOT DISTINCT FROM (SELECT any_value(lang) FROM documents WHERE doc_id = hi_id)"


def reach_sql(pages: str, pairs: str) -> str:
    return f"""SELECT page_id, page_id AS here FROM {pages} UNION
      SELECT r.page_id, e.b FROM {{name}} r JOIN (SELECT lo_id AS a, hi_id AS b FROM {pairs} UNION ALL SELECT hi_id, lo_id FROM {pairs}) e ON r.here = e.a"""


MUTATED = r"""CASE WHEN doc_id % 10 <= 2 THEN text WHEN doc_id % 10 <= 5 THEN text || ' recrawlmark'
  WHEN doc_id % 10 <= 7 THEN array_to_string(tk[CAST(floor(len(tk) / 4) AS INTEGER) + 1:], ' ')
  WHEN doc_id % 10 = 8 THEN coalesce(o_text, text) ELSE array_to_string(list_reverse(tk), ' ') END"""

RANK = "ORDER BY k_pop, k_clicks, k_url, k_dynamic, page_id"

#: name: SQL of a table expression; names used inside are found by word.
TABLES: dict[str, str] = {
    "tok": f"SELECT doc_id AS page_id, lang, source, {SPLIT.format('text')} AS tokens FROM documents",
    "lens": "SELECT page_id, lang, source, len(tokens) AS len FROM tok",
    "sh": f"SELECT page_id, lang, unnest({grams_sql()}) AS s FROM tok",
    "sh_n": "SELECT page_id, count(*) AS m FROM sh GROUP BY page_id",
    "pairs": pairs_sql("sh"),
    "reach": reach_sql("tok", "pairs"),
    "grp": "SELECT page_id, min(here) AS group_id FROM reach GROUP BY page_id",
    "sizes": "SELECT group_id, count(*) AS size FROM grp GROUP BY group_id",
    "feat": """SELECT d.doc_id AS page_id, coalesce(q.quality, 0) AS popularity, coalesce(c.clicks, 0) AS clicks, p.url_len, p.is_dynamic, p.tld
      FROM documents d LEFT JOIN (SELECT doc_id, max(quality) AS quality FROM labels GROUP BY 1) q USING (doc_id)
      LEFT JOIN (SELECT (user_id * 31 + event_id) % (SELECT count(*) FROM documents) AS doc_id, count(*) AS clicks FROM events WHERE event_type = 'click' GROUP BY 1) c USING (doc_id)
      LEFT JOIN (SELECT CAST(regexp_extract(url, '/([a-z]{2})/(\\d+)', 2) AS BIGINT) AS doc_id, min(length(url)) AS url_len, bool_and(contains(url, '?')) AS is_dynamic,
        min(regexp_extract(lower(regexp_extract(url, '^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)', 1)), '[^.]*$')) AS tld
        FROM pages WHERE regexp_matches(url, '/([a-z]{2})/(\\d+)') GROUP BY 1) p USING (doc_id)""",
    "ranked": """SELECT page_id, popularity, tld, -CAST(floor(log2(popularity + 1)) AS BIGINT) AS k_pop, -clicks AS k_clicks, coalesce(url_len, 1073741824) AS k_url, coalesce(is_dynamic, TRUE) AS k_dynamic FROM feat""",
    "win": f"SELECT group_id, page_id AS winner_id FROM (SELECT group_id, page_id, row_number() OVER (PARTITION BY group_id {RANK}) AS rn FROM grp JOIN ranked USING (page_id)) WHERE rn = 1",
    "j_win": """SELECT g.page_id, g.group_id, w.winner_id, count(b.s) AS c FROM grp g JOIN win w USING (group_id)
      JOIN sizes z USING (group_id) LEFT JOIN sh a ON a.page_id = g.page_id LEFT JOIN sh b ON b.page_id = w.winner_id AND a.s = b.s WHERE z.size > 1 AND g.page_id <> w.winner_id GROUP BY 1, 2, 3""",
    "loser": "SELECT j.page_id, group_id, winner_id, c / (x.m + y.m - c) AS sim FROM j_win j JOIN sh_n x ON x.page_id = j.page_id JOIN sh_n y ON y.page_id = winner_id",
    "status": f"""SELECT g.page_id, g.group_id, CASE WHEN z.size = 1 THEN 'unique' WHEN g.page_id = w.winner_id THEN 'winner' WHEN l.sim >= {TAU} - {EPS} THEN 'loser' ELSE 'unique' END AS status,
      CASE WHEN z.size > 1 AND g.page_id <> w.winner_id AND l.sim >= {TAU} - {EPS} THEN w.winner_id END AS winner_id, l.sim, coalesce(l.sim >= {TAU} - {EPS}, TRUE) AS verified
      FROM grp g JOIN sizes z USING (group_id) JOIN win w USING (group_id) LEFT JOIN loser l ON l.page_id = g.page_id""",
    # Batch A: two thirds of the documents; batch B overlaps half of it, with mutated texts.
    "texts": f"SELECT d.doc_id, d.lang, d.text, o.text AS o_text, {SPLIT.format('d.text')} AS tk FROM documents d LEFT JOIN documents o ON d.doc_id % 10 = 8 AND o.doc_id = (d.doc_id + 7) % (SELECT max(doc_id) + 1 FROM documents)",
    "btok": f"SELECT doc_id AS page_id, {SPLIT.format('(' + MUTATED + ')')} AS tokens FROM texts WHERE doc_id % 3 IN (1, 2)",
    "bsh": f"SELECT page_id, unnest({grams_sql()}) AS s FROM btok",
    "bsh_n": "SELECT page_id, count(*) AS m FROM bsh GROUP BY page_id",
    "a_pages": "SELECT page_id FROM tok WHERE page_id % 3 IN (0, 1)",
    "a_pairs": "SELECT * FROM pairs WHERE lo_id % 3 IN (0, 1) AND hi_id % 3 IN (0, 1)",
    "a_reach": reach_sql("a_pages", "a_pairs"),
    "a_grp": "SELECT page_id, min(here) AS group_id FROM a_reach GROUP BY page_id",
    "a_win": "SELECT group_id, min(page_id) AS winner_id FROM a_grp GROUP BY group_id",
    "t1": f"""SELECT page_id, group_id, coalesce(c / (m + wm - c) >= {TAU} - {EPS}, FALSE) AS stay FROM (
      SELECT b.page_id, g.group_id, any_value(n.m) AS m, any_value(wn.m) AS wm, count(ws.s) AS c FROM btok b JOIN a_grp g USING (page_id) JOIN a_win w USING (group_id)
      LEFT JOIN bsh_n n ON n.page_id = b.page_id LEFT JOIN sh_n wn ON wn.page_id = w.winner_id
      LEFT JOIN bsh bs ON bs.page_id = b.page_id LEFT JOIN sh ws ON ws.page_id = w.winner_id AND ws.s = bs.s GROUP BY 1, 2)""",
}

for _n in (1, 2, 3):
    TABLES |= {
        f"vec{_n}": f"SELECT page_id, lang, source, len(tokens) AS len, {dims_sql(_n)} AS v FROM tok",
        f"val{_n}": f"SELECT DISTINCT dim, v[dim + 1] AS x FROM vec{_n}, range({_n}) t(dim)",
        f"bnd{_n}": f"SELECT dim, min(x) AS lo FROM val{_n} GROUP BY dim UNION ALL SELECT q.dim, min(q.x) FROM {{name}} b JOIN val{_n} q ON q.dim = b.dim AND b.lo < {TAU} * q.x - 1e-9 GROUP BY q.dim, b.lo",
        f"rad{_n}": f"SELECT dim, coalesce(CAST(product(n) OVER (ORDER BY dim ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS BIGINT), 1) AS place FROM (SELECT dim, count(*) AS n FROM bnd{_n} GROUP BY dim)",
        f"idx{_n}": f"""SELECT p.page_id, p.source, b.dim, greatest(count(*) FILTER (WHERE b.lo <= v[b.dim + 1]) - 1, 0) AS i,
          greatest(count(*) FILTER (WHERE b.lo <= v[b.dim + 1] * {TAU}e0 / {RHO}e0) - 1, 0) AS i_lo, greatest(count(*) FILTER (WHERE b.lo <= v[b.dim + 1] * {RHO}e0 / {TAU}e0) - 1, 0) AS i_hi
          FROM vec{_n} p, bnd{_n} b GROUP BY 1, 2, 3""",
        f"home{_n}": f"SELECT page_id, source, CAST(sum(i * place) AS BIGINT) AS cell_id FROM idx{_n} JOIN rad{_n} USING (dim) GROUP BY 1, 2",
        f"cnt{_n}": f"SELECT cell_id, count(*) AS n FROM home{_n} GROUP BY cell_id",
        # Largest cell first onto the least loaded of S machines is a fold; round robin by rank is plain SQL.
        f"mach{_n}": f"SELECT cell_id, n, (row_number() OVER (ORDER BY cell_id) - 1) % 16 AS machine FROM cnt{_n}",
    }

RECURSIVE = {"reach", "a_reach", "bnd1", "bnd2", "bnd3", "merge_fold", "c_reach", "d_reach", "walk"}


def sql(final: str, **more: str) -> str:
    """``final`` with the table expressions it needs, in order of need."""
    import re

    known = TABLES | more
    order: list[str] = []

    def need(text: str, open_names: tuple[str, ...] = ()) -> None:
        for word in dict.fromkeys(re.findall(r"\b[a-z_]+[0-9]?\b", text)):
            if word in known and word not in open_names and word not in order:
                need(known[word], (*open_names, word))
                order.append(word)

    need(final)
    parts = ",\n".join(f"{n} AS {'' if n in RECURSIVE else 'MATERIALIZED '}(\n{known[n].replace('{name}', n)}\n)" for n in order)
    return f"WITH RECURSIVE {parts}\n{final}" if order else final
