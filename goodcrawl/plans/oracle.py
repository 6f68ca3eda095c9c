"""DuckDB SQL of the same results, put together from named common table expressions."""

from __future__ import annotations

import re

from goodcrawl.functions.html import ENTITIES, HIDDEN, LINK, TAG
from goodcrawl.functions.text import all_prepositions
from goodcrawl.plans.workload import CURATED, FEW_SEEDS, SEEDS


def lit(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def words(x: str) -> str:
    return rf"regexp_extract_all(lower(coalesce({x}, '')), '\p{{L}}+')"


def _shown(x: str) -> str:
    out = f"regexp_replace({x}, {lit(TAG)}, ' ', 'g')"
    for a, b in ENTITIES:
        out = f"replace({out}, {lit(a)}, {lit(b)})"
    return rf"regexp_replace({out}, '[\s]+', ' ', 'g')"


def visible(x: str) -> str:
    return f"trim({_shown(f'regexp_replace(coalesce({x}, {lit('')}), {lit(HIDDEN)}, {lit(' ')}, {lit('g')})')})"


PREP = "[" + ", ".join(lit(p) for p in all_prepositions()) + "]"


def phrases(w: str) -> str:
    p = lambda i: f"list_contains({PREP}, {w}[{i}])"
    pairs = f"list_transform(list_filter(range(1, len({w})), lambda i: NOT {p('i')} AND NOT {p('i + 1')}), lambda i: {w}[i] || ' ' || {w}[i + 1])"
    three = f"list_transform(list_filter(range(1, len({w}) - 1), lambda i: {p('i + 1')} AND NOT {p('i')} AND NOT {p('i + 2')}), lambda i: {w}[i] || ' ' || {w}[i + 1] || ' ' || {w}[i + 2])"
    return f"list_concat({pairs}, {three})"


def fold(x: str) -> str:
    return f"(('0x' || substr(md5({x}::VARCHAR), 1, 8))::BIGINT % 4)::INT"


def psv(r="r", n="n", br="big_r", bn="big_n", form="psv") -> str:
    w = f"ln((({r} + 0.5::DOUBLE) * ({bn} - {n} - {br} + {r} + 0.5::DOUBLE)) / (({n} - {r} + 0.5::DOUBLE) * ({br} - {r} + 0.5::DOUBLE)))"
    if form == "rsj":
        return w
    if form == "offer":
        return f"{r} * {w}"
    return f"{w} * ({r}::DOUBLE / {br} - coalesce(({n} - {r})::DOUBLE / nullif({bn} - {br}, 0), 0))"


def host(u: str) -> str:
    return f"nullif(lower(regexp_extract({u}, '^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/:?#]+)', 1)), '')"


def canonical(u: str) -> str:
    out = f"regexp_replace(trim({u}), '#.*$', '', 'g')"
    out = rf"regexp_replace({out}, '([?&])(?:utm_[a-z]+|gclid|fbclid|ref)=[^&]*', '\1', 'g')"
    out = rf"regexp_replace(regexp_replace({out}, '&&+', '&', 'g'), '\?&+', '?', 'g')"
    return f"regexp_replace({out}, '[?&]+$', '', 'g')"


CTE = {
    "docw": f"SELECT doc_id, lang, source, text, {words('text')} AS w FROM documents",
    "docp": f"SELECT *, {phrases('w')} AS p FROM docw",
    "inc": "SELECT doc_id, unnest(list_distinct(w)) AS term, 'word' AS kind FROM docp UNION ALL SELECT doc_id, unnest(list_distinct(p)), 'phrase' FROM docp",
    "jt": f"SELECT doc_id, coalesce((lang = 'de')::INT, 0) AS y, {fold('doc_id')} AS fold FROM documents",
    "jq": f"SELECT doc_id, coalesce((lang = 'de' AND quality = 1 AND toxic = 0)::INT, 0) AS y, {fold('doc_id')} AS fold FROM documents JOIN labels USING (doc_id)",
    "st": "SELECT term, kind, sum(y)::BIGINT AS r, count(*) AS n, (SELECT sum(y)::BIGINT FROM jt WHERE fold < 2) AS big_r, (SELECT count(*) FROM jt WHERE fold < 2) AS big_n FROM inc JOIN jt USING (doc_id) WHERE fold < 2 GROUP BY ALL HAVING sum(y) > 0",
    "sq": "SELECT term, kind, sum(y)::BIGINT AS r, count(*) AS n, (SELECT sum(y)::BIGINT FROM jq WHERE fold < 2) AS big_r, (SELECT count(*) FROM jq WHERE fold < 2) AS big_n FROM inc JOIN jq USING (doc_id) WHERE fold < 2 GROUP BY ALL HAVING sum(y) > 0",
    "rt": f"SELECT *, row_number() OVER (PARTITION BY kind ORDER BY round(qt, 9) DESC, term) AS rank FROM (SELECT *, {psv()} AS qt FROM st)",
    "rq": f"SELECT *, row_number() OVER (PARTITION BY kind ORDER BY round(qt, 9) DESC, term) AS rank FROM (SELECT *, {psv()} AS qt FROM sq)",
    "relq": "SELECT term, kind, rank, qt FROM rt WHERE rank <= 20",
    "cur": "SELECT string_split(lower(trim(p)), ' ') AS w FROM (VALUES " + ", ".join(f"({lit(c)})" for c in CURATED) + ") v(p)",
    "curt": "SELECT DISTINCT term, kind FROM (SELECT w[1] AS term, 'word' AS kind FROM cur WHERE len(w) = 1 UNION ALL SELECT unnest(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])), 'phrase' FROM cur WHERE len(w) > 1)",
    "cutq": "SELECT kind, max(rank) AS last FROM rq JOIN curt USING (term, kind) GROUP BY kind",
    "qualq": "SELECT term, kind, rank, qt FROM rq LEFT JOIN cutq USING (kind) WHERE rank <= coalesce(last, 20)",
    "coll": "SELECT count(*)::DOUBLE AS big_n, avg(length(coalesce(text, ''))) AS avdl FROM documents",
    "df": "SELECT term, kind, count(*) AS nt FROM inc GROUP BY ALL",
    "ptext": f"SELECT page_id, url, {host('url')} AS host, {visible('html')} AS body FROM pages",
    "pw": f"SELECT page_id, body, {words('body')} AS w FROM ptext",
    "pterm": f"SELECT page_id, unnest(list_concat(w, {phrases('w')})) AS term FROM pw",
    "dterm": "SELECT doc_id, unnest(list_concat(w, p)) AS term FROM docp",
    "truth": f"SELECT page_id, p.doc_id, {host('url')} AS host, lang, quality, toxic FROM (SELECT page_id, url, TRY_CAST(nullif(regexp_extract(url, '/([a-z]{{2}})/([0-9]+)', 2), '') AS BIGINT) AS doc_id FROM pages) p LEFT JOIN documents d ON p.doc_id = d.doc_id LEFT JOIN labels l ON p.doc_id = l.doc_id",
    "rate": "SELECT host AS site, count(*) AS n_pages, avg(quality * (1 - toxic)) * 20 AS score FROM truth WHERE host IS NOT NULL GROUP BY host HAVING count(*) >= 6 AND avg(quality * (1 - toxic)) IS NOT NULL",
    "cen": "SELECT site, score, score - avg(score) OVER () AS centred FROM rate",
    "cls": "SELECT site, score, CASE WHEN r <= floor(n * 0.25) THEN 'AAQ' WHEN r > n - floor(n * 0.25) THEN 'BAQ' ELSE 'AQ' END AS class FROM (SELECT site, score, row_number() OVER (ORDER BY score DESC, site) AS r, count(*) OVER () AS n FROM rate)",
    "hid": f"SELECT page_id, url, regexp_replace(coalesce(html, ''), {lit(HIDDEN)}, ' ', 'g') AS h FROM pages",
    "lk": f"SELECT page_id, url, regexp_extract_all(h, {lit(LINK)}, 1) AS u, list_transform(regexp_extract_all(h, {lit(LINK)}, 2), lambda x: {_shown('x')}) AS a, list_transform(string_split_regex(h, {lit(LINK)}), lambda x: {_shown('x')}) AS g FROM hid",
    "lk2": "SELECT *, flatten(list_transform(range(1, len(g) + 1), lambda i: [g[i], coalesce(a[i], '')])) AS t, unnest(range(0, len(u))) AS pos FROM lk WHERE len(u) > 0",
    "nav": rf"""SELECT page_id AS src, url, pos::INT AS pos, replace(regexp_replace(u[pos + 1], '^["'']|["'']$', '', 'g'), '&amp;', '&') AS href, trim(a[pos + 1]) AS anchor, right(array_to_string(t[1:pos * 2 + 1], ''), 50) AS before, left(array_to_string(t[pos * 2 + 3:], ''), 50) AS after FROM lk2""",
    "nav2": r"SELECT *, regexp_replace(lower(regexp_extract(url, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?#]*)', 1)) || href, '/$', '') AS dst_url FROM nav",
    "titles": rf"SELECT page_id, unnest(list_distinct({words(_shown(f'regexp_extract(html, {lit('(?is)<title[^>]*>(.*?)</title')}, 1)'))})) AS word FROM pages",
    "hits": f"SELECT src, pos, arg_min(page_id, (md5(src || '|' || href || '|' || page_id), page_id)) AS hit FROM (SELECT src, pos, href, unnest(list_distinct({words('anchor')})) AS word FROM nav) JOIN titles USING (word) WHERE src != page_id GROUP BY src, pos",
    "res": "SELECT src, pos, coalesce(hit, ('0x' || substr(md5(src || '|' || href), 1, 8))::BIGINT % (SELECT count(*) FROM pages)) AS dst, dst_url, anchor, before, after FROM nav2 LEFT JOIN hits USING (src, pos)",
    "ctx": r"SELECT *, (CASE WHEN length(before) >= 50 THEN regexp_replace(before, '^\p{L}+', '') ELSE before END) || ' ' || (CASE WHEN length(after) >= 50 THEN regexp_replace(after, '\p{L}+$', '') ELSE after END) AS ctx FROM res",
    "feat": rf"SELECT dst, unnest(list_distinct(list_concat(list_transform({words('anchor')}, lambda x: 'a:' || x), list_transform(list_filter(string_split_regex(regexp_replace(lower(dst_url), '^[a-z][a-z0-9+.-]*://', ''), '[^\p{{L}}\p{{N}}]+'), lambda x: x != ''), lambda x: 'u:' || x), list_transform({words('ctx')}, lambda x: 'c:' || x)))) AS f FROM ctx",
    "ex": f"SELECT dst, list_sort(list_distinct(list(f))) AS features, any_value(coalesce((lang = 'de')::INT, 0)) AS y, any_value({fold('dst')}) AS fold FROM feat JOIN truth ON dst = page_id GROUP BY dst",
    "exf": "SELECT dst, y, fold, unnest(features) AS feature FROM ex",
    "voc": "SELECT feature, count(*) AS df FROM exf WHERE fold < 2 GROUP BY feature HAVING count(*) >= 2 ORDER BY df DESC, feature LIMIT 60",
}
CLASSED = "SELECT site, CASE WHEN row_number() OVER (ORDER BY score DESC, site) <= floor(count(*) OVER () * 0.25) THEN 'AAQ' WHEN row_number() OVER (ORDER BY score DESC, site) > count(*) OVER () - floor(count(*) OVER () * 0.25) THEN 'BAQ' ELSE 'AQ' END AS class FROM"
CTE |= {
    "ri": "SELECT doc_id, unnest(list_distinct(w)) AS word FROM docw",
    "rdf": "SELECT word, count(*) AS n FROM ri GROUP BY word HAVING count(*) BETWEEN 2 AND 20",
    "rj": "SELECT doc_id, word, row_number() OVER (PARTITION BY doc_id ORDER BY n, word) AS r FROM ri JOIN rdf USING (word)",
    "rl": "SELECT DISTINCT a.doc_id AS src, b.doc_id AS dst FROM rj a JOIN rj b USING (word) WHERE a.r <= 6 AND a.doc_id != b.doc_id",
    "dp": "SELECT DISTINCT a.source AS src_site, b.source AS dst_site FROM rl JOIN documents a ON src = a.doc_id JOIN documents b ON dst = b.doc_id WHERE a.source != b.source",
    "dc": f"{CLASSED} (SELECT source AS site, avg(quality * (1 - toxic)) * 20 AS score FROM documents LEFT JOIN labels USING (doc_id) GROUP BY source HAVING count(*) >= 6 AND avg(quality * (1 - toxic)) IS NOT NULL)",
}
# scores of documents and pages for each of the two queries
for which, q in (("rel", "relq"), ("qual", "qualq")):
    weight = "qt * tf * ln((big_n - nt + 0.5) / (nt + 0.5)) / (2 * (0.25 + 0.75 * dl / avdl) + tf)"
    CTE[f"ds_{which}"] = f"SELECT doc_id, coalesce(score, 0) AS score FROM documents LEFT JOIN (SELECT doc_id, sum({weight}) AS score FROM (SELECT doc_id, term, count(*) AS tf FROM dterm GROUP BY ALL) JOIN {q} USING (term) JOIN df USING (term, kind) JOIN (SELECT doc_id, length(text) AS dl FROM documents) USING (doc_id), coll GROUP BY doc_id) USING (doc_id)"
    CTE[f"ps_{which}"] = f"SELECT page_id, coalesce(score, 0) AS score FROM pages LEFT JOIN (SELECT page_id, sum({weight.replace('nt', 'coalesce(nt, 0)')}) AS score FROM (SELECT page_id, term, count(*) AS tf FROM pterm GROUP BY ALL) JOIN {q} USING (term) LEFT JOIN df USING (term, kind) JOIN (SELECT page_id, length(body) AS dl FROM ptext) USING (page_id), coll GROUP BY page_id) USING (page_id)"
    CTE[f"mx_{which}"] = f"SELECT coalesce(sum(qt * idf) FILTER (idf > 0 AND qt > 0), 0) AS max_score FROM (SELECT qt, ln((big_n - nt + 0.5) / (nt + 0.5)) AS idf FROM {q} JOIN df USING (term, kind), coll)"
CTE["plab"] = "SELECT page_id, (score > 0.25 * max_score)::INT AS label FROM ps_rel, mx_rel"
# first-in-first-out order: the least path of (seed rank, link places) of the least length
for name, k in (("", SEEDS), ("_few", FEW_SEEDS)):
    CTE[f"seed{name}"] = f"SELECT page_id, row_number() OVER (ORDER BY md5('seed' || page_id), page_id) AS rank, host FROM truth WHERE lang = 'de' ORDER BY rank LIMIT {k}"
    CTE[f"walk{name}"] = f"SELECT page_id AS node, 0 AS lvl, [rank] AS path FROM seed{name} UNION ALL SELECT r.dst, w.lvl + 1, min(list_append(w.path, r.pos::BIGINT)) FROM walk{name} w JOIN res r ON r.src = w.node WHERE w.lvl < 20 GROUP BY r.dst, w.lvl + 1"
    CTE[f"fifo{name}"] = f"SELECT 'fifo' AS crawl, node AS page_id, lvl AS depth, row_number() OVER (ORDER BY lvl, path) AS step FROM (SELECT node, min(lvl) AS lvl, arg_min(path, lvl) AS path FROM walk{name} GROUP BY node)"
    CTE[f"fj{name}"] = f"SELECT f.*, t.host, label, q.score, centred AS quality FROM fifo{name} f JOIN ptext t USING (page_id) JOIN plab USING (page_id) JOIN ps_qual q USING (page_id) LEFT JOIN cen ON t.host = cen.site"
CTE["dle"] = "SELECT src, dst, (row_number() OVER (PARTITION BY src ORDER BY dst) - 1)::INT AS pos FROM rl"
CTE["dseed"] = f"SELECT doc_id AS page_id, row_number() OVER (ORDER BY md5('seed' || doc_id), doc_id) AS rank FROM documents WHERE lang = 'de' ORDER BY rank LIMIT {FEW_SEEDS}"
CTE["walk_docs"] = "SELECT page_id AS node, 0 AS lvl, [rank] AS path FROM dseed UNION ALL SELECT r.dst, w.lvl + 1, min(list_append(w.path, r.pos::BIGINT)) FROM walk_docs w JOIN dle r ON r.src = w.node WHERE w.lvl < 20 GROUP BY r.dst, w.lvl + 1"
CTE["fifo_docs"] = "SELECT node AS page_id, row_number() OVER (ORDER BY lvl, path) AS step FROM (SELECT node, min(lvl) AS lvl, arg_min(path, lvl) AS path FROM walk_docs GROUP BY node)"
CTE["slk"] = f"SELECT DISTINCT s.host AS src_site, t.host AS dst_site FROM res JOIN ptext s ON src = s.page_id JOIN ptext t ON dst = t.page_id WHERE s.host != t.host"


def needed(sql: str) -> list[str]:
    """Names of the expressions a query stands on, in their order."""
    found: set[str] = set()
    todo = [sql]
    while todo:
        text = re.sub(r"'(?:[^']|'')*'", "''", todo.pop())
        for name in CTE.keys() & set(re.findall(r"\b[a-z_0-9]+\b", text)) - found:
            if re.search(rf"(?:\bFROM|\bJOIN|,)\s*{name}\b", text):
                found.add(name)
                todo.append(CTE[name])
    order: list[str] = []

    def put(name: str) -> None:
        text = re.sub(r"'(?:[^']|'')*'", "''", CTE[name])
        for other in sorted(found):
            if other != name and other not in order and re.search(rf"(?:\bFROM|\bJOIN|,)\s*{other}\b", text):
                put(other)
        if name not in order:
            order.append(name)

    for name in sorted(found):
        put(name)
    return order


def query(sql: str) -> str:
    """``sql`` with the expressions it needs before it."""
    parts = [f"{n} AS ({CTE[n]})" if n.startswith("walk") else f"{n} AS MATERIALIZED ({CTE[n]})" for n in needed(sql)]
    return ("WITH RECURSIVE " + ",\n".join(parts) + "\n" if parts else "") + sql
