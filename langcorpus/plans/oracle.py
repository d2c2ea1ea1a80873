"""DuckDB twins of the expressions and of the identifier, as SQL text for the side-by-side check."""

from __future__ import annotations

from ..functions.text import BLOCK_TAGS, ENTITIES, LANGUAGES, MEDIA, TARGETS

LETTERS = "regexp_replace(text, '[^\\p{L}]', '', 'g')"
TRAIN = f"substr(md5({LETTERS}), 1, 1) < '8'"
LETTERS_KEY = f"md5(CASE WHEN {LETTERS} = '' THEN '#' || text ELSE {LETTERS} END)"
KEY = f"coalesce({LETTERS_KEY}, 'null|' || doc_id)"
TARGET = "lang IN ('de', 'es', 'fr')"
HOST = "lower(regexp_extract(url, '^[a-zA-Z]+://([^/?#]*)', 1))"
PATH_LANG = "regexp_extract(url, '://[^/]*/([a-z]{2})/', 1)"


def tok(text: str = "text") -> str:
    return f"list_filter(string_split(regexp_replace(lower({text}), '[^\\p{{L}}]+', ' ', 'g'), ' '), lambda x: x <> '')"


def strip(html: str = "html", scope: str = "page") -> str:
    t = html if scope == "page" else f"regexp_extract({html}, '(?is)<article[^>]*>(.*?)</article>', 1)"
    for pattern, to in (("(?is)<(script|style)[^>]*>.*?</(script|style)>", " "), ("(?s)<!--.*?-->", " "), (f"(?i)</?({BLOCK_TAGS})[^a-zA-Z>]*[^>]*>", "\n"), ("<[^>]*>", " ")):
        t = f"regexp_replace({t}, '{pattern}', '{to}', 'g')"
    for name, char in ENTITIES:
        t = "replace({}, '{}', '{}')".format(t, name, char.replace("'", "''"))
    t = f"regexp_replace(regexp_replace({t}, '[ \\t\\r]+', ' ', 'g'), ' ?\\n[ \\n]*', '\n', 'g')"
    return f"trim(regexp_replace({t}, '^\\n|\\n$', '', 'g'))"


def windows(text: str = "text", size: int = 100, step: int = 50) -> str:
    count = f"CASE WHEN length({text}) <= {size} THEN 1 ELSE (length({text}) - {size}) // {step} + 1 END"
    return f"list_transform(range(0, {count}), lambda i: {{'i': CAST(i AS INT), 'start': CAST(i * {step} + 1 AS INT), 'w': substr({text}, CAST(i * {step} + 1 AS INT), {size})}})"


def excerpts(placement: str = "even", k: int = 3, m: int = 100, key: str = "doc_id") -> str:
    room = f"greatest(length(text) - {m}, 0)"
    at = {
        "even": f"(i * {room}) // {max(1, k - 1)}",
        "head": f"least(i * {m}, {room})",
        "hash": f"CAST('0x' || substr(md5(CAST({key} AS VARCHAR) || '|' || CAST(i AS VARCHAR)), 1, 8) AS BIGINT) % ({room} + 1)",
    }[placement]
    return f"list_transform(range(0, {k}), lambda i: {{'pos': CAST(i AS INT), 'start': CAST({at} + 1 AS INT), 'e': substr(text, CAST({at} + 1 AS INT), {m})}})"


def _list(items) -> str:
    return "[" + ", ".join(items) + "]"


def model(orders=(1, 2, 3), where: str = TRAIN, languages=LANGUAGES, docs: str = "documents", p: str = "") -> str:
    """CTEs ``counts``, ``model(o, feature, lang, cnt, cost)`` and ``wide(o, feature, costs)``, their names after ``p``."""
    ks = ", ".join(f"({k})" for k in orders)
    slots = _list(f"coalesce(max(cost) FILTER (lang = '{x}'), 7000000)" for x in languages)
    return f"""
{p}wc AS (SELECT lang, word, count(*) AS n FROM (SELECT lang, unnest({tok()}) AS word FROM {docs} WHERE {where}) GROUP BY ALL),
{p}wg AS (SELECT lang, n, k AS o, unnest(list_transform(range(1, length(word) + 4 - k), lambda i: substr(' ' || word || ' ', CAST(i AS INT), k))) AS feature FROM {p}wc, (VALUES {ks}) t(k)),
{p}counts AS (SELECT 0 AS o, word AS feature, lang, n AS cnt FROM {p}wc UNION ALL SELECT o, feature, lang, CAST(sum(n) AS BIGINT) FROM {p}wg GROUP BY ALL),
{p}tot AS (SELECT o, lang, sum(cnt) AS total FROM {p}counts GROUP BY ALL),
{p}model AS (SELECT c.o, feature, c.lang, cnt, CAST(round(-log10(CAST(cnt AS DOUBLE) / total) * 1000000) AS BIGINT) AS cost FROM {p}counts c JOIN {p}tot USING (o, lang)),
{p}wide AS MATERIALIZED (SELECT o, feature, {slots} AS costs FROM {p}model GROUP BY o, feature)"""


def identified(keys: str, orders=(1, 2, 3), name: str = "ident", src: str = "src", allowed: str | None = None, languages=LANGUAGES, wide: str = "wide") -> str:
    """CTEs that end in ``name(keys, lang, cost, runner_up, margin, units)`` for a relation ``src(keys, text)``."""
    n = len(languages)
    ks = ", ".join(f"({k})" for k in orders)
    p = name
    sums = ", ".join(f"sum(costs[{j}]) AS s{j}" for j in range(1, n + 1))
    mean = _list(f"s{j} // u" for j in range(1, n + 1))
    none = _list(["7000000"] * n)
    total = ", ".join(f"sum(n * costs[{j}]) AS c{j}" for j in range(1, n + 1))
    named = _list(f"{{'t': c{j}, 'l': '{x}'}}" for j, x in enumerate(languages, 1))
    if allowed:
        named = f"list_filter({named}, lambda s: list_contains({allowed}, s.l))"
    more = f", any_value({allowed}) AS {allowed}" if allowed else ""
    carry = f", {allowed}" if allowed else ""
    return f"""
{p}_tk AS MATERIALIZED (SELECT {keys}{carry}, word, count(*) AS n FROM (SELECT {keys}{carry}, unnest({tok()}) AS word FROM {src}) GROUP BY ALL),
{p}_kw AS MATERIALIZED (SELECT d.word, w.costs FROM (SELECT DISTINCT word FROM {p}_tk) d LEFT JOIN {wide} w ON w.o = 0 AND w.feature = d.word),
{p}_ug AS (SELECT word, k AS o, unnest(list_transform(range(1, length(word) + 4 - k), lambda i: substr(' ' || word || ' ', CAST(i AS INT), k))) AS feature FROM {p}_kw, (VALUES {ks}) t(k) WHERE costs IS NULL),
{p}_ms AS (SELECT word, o, count(*) AS u, {sums} FROM {p}_ug JOIN {wide} USING (o, feature) GROUP BY word, o),
{p}_bo AS (SELECT word, arg_max({mean}, o) AS costs FROM {p}_ms GROUP BY word),
{p}_sw AS MATERIALIZED (SELECT k.word, coalesce(k.costs, b.costs, {none}) AS costs FROM {p}_kw k LEFT JOIN {p}_bo b USING (word)),
{p}_tc AS (SELECT {keys}{more}, sum(n) AS units, {total} FROM {p}_tk JOIN {p}_sw USING (word) GROUP BY {keys}),
{p}_an AS (SELECT {keys}, CAST(units AS BIGINT) AS units, list_sort({named}) AS r FROM {p}_tc),
{p} AS MATERIALIZED (SELECT {keys}, coalesce(r[1].l, 'und') AS lang, CAST(r[1].t // units AS BIGINT) AS cost, r[2].l AS runner_up, CAST((r[2].t - r[1].t) // units AS BIGINT) AS margin, coalesce(units, 0) AS units, r FROM (SELECT DISTINCT {keys} FROM {src}) LEFT JOIN {p}_an USING ({keys}))"""


def unit_sets(name: str, src: str, keys: str, allowed: str | None = None, threshold: int = 2, counting: str = "consecutive", languages=LANGUAGES, wide: str = "wide", text: str = "text") -> str:
    """CTEs from ``src(keys, text)`` to ``name_set(keys, held, langs)``, ``name_sh(keys, lang, n, ppm)`` and
    ``name_top(keys, lang, ppm)``, by windows and the automaton."""
    carry = f", {allowed}" if allowed else ""
    return f"""
{name}_win AS (SELECT {keys}{carry}, x.i AS i, x.w AS text FROM (SELECT {keys}{carry}, unnest({windows(text)}) AS x FROM {src})),
{identified(keys + ", i", name=name + "_lab", src=name + "_win", allowed=allowed, languages=languages, wide=wide)},
{name}_arr AS (SELECT {keys}, list(lang ORDER BY i) AS labels FROM {name}_lab GROUP BY {keys}),
{name}_set AS MATERIALIZED (SELECT {keys}, held, list_sort(list_distinct(held)) AS langs FROM (SELECT {keys}, {held("labels", threshold, counting)} AS held FROM {name}_arr WHERE len(list_filter(labels, lambda x: x <> 'und')) > 0)),
{name}_one AS (SELECT {keys}, unnest(held) AS lang FROM {name}_set),
{name}_sh AS MATERIALIZED (SELECT {keys}, lang, count(*) AS n, CAST(count(*) * 1000000 // sum(count(*)) OVER (PARTITION BY {keys}) AS BIGINT) AS ppm FROM {name}_one GROUP BY {keys}, lang),
{name}_top AS MATERIALIZED (SELECT {keys}, lang, ppm FROM (SELECT *, row_number() OVER (PARTITION BY {keys} ORDER BY n DESC, lang) AS k FROM {name}_sh) WHERE k = 1)"""


def repertoire(langs: str, others: bool = True, languages=LANGUAGES, targets=TARGETS) -> str:
    found = f"list_filter({langs}, lambda x: x IN ({', '.join(repr(x) for x in targets)}))"
    return f"list_concat({found}, {_list(repr(x) for x in languages if x not in targets)})" if others else found


def held(labels: str, threshold: int = 2, counting: str = "consecutive") -> str:
    """List of held languages for a list of window labels, as a reduction."""
    given = f"list_filter({labels}, lambda x: x <> 'und')"
    same_cand = "s.cand IS NOT DISTINCT FROM x.cur"
    miss = f"CASE WHEN {same_cand} THEN s.miss + 1 ELSE 1 END" if counting == "same_run" else "s.miss + 1"
    match = "s.miss" if counting == "cumulative" else "0"
    fresh, same = "s.cur IS NULL", "s.cur = x.cur"
    switch = f"(NOT ({same}) AND ({miss}) > {threshold})"
    take = f"({fresh} OR {switch})"
    return f"""list_reduce(list_prepend({{'cur': CAST(NULL AS VARCHAR), 'miss': 0, 'cand': CAST(NULL AS VARCHAR), 'held': CAST([] AS VARCHAR[])}},
 list_transform({given}, lambda y: {{'cur': y, 'miss': 0, 'cand': CAST(NULL AS VARCHAR), 'held': CAST([] AS VARCHAR[])}})),
 lambda s, x: {{'cur': CASE WHEN {take} THEN x.cur ELSE s.cur END,
  'miss': CASE WHEN {take} THEN 0 WHEN {same} THEN {match} ELSE {miss} END,
  'cand': CASE WHEN {take} OR {same} THEN NULL ELSE x.cur END,
  'held': list_append(s.held, CASE WHEN {take} THEN x.cur ELSE s.cur END)}}).held"""


def merged(pieces: str, guessed: str) -> str:
    """Pieces with those joined again whose border ends no sentence, as a reduction over one-element lists."""
    token = "regexp_extract(a[-1], '(?:^|[ (])(\\p{L}{1,4})\\.$', 1)"
    open_ = f"(list_contains({guessed}, {token}) OR length({token}) = 1 OR regexp_matches(b[1], '^\\p{{Ll}}'))"
    return f"""coalesce(list_reduce(list_transform({pieces}, lambda x: [x]), lambda a, b: CASE WHEN {open_} THEN list_append(a[:-2], a[-1] || ' ' || b[1]) ELSE list_append(a, b[1]) END), [])"""


def split_sentences(line: str = "line", listed: str | None = None) -> str:
    marked = f"regexp_replace({line}, '([.!?]+)[ \\t]+', '\\1' || chr(1), 'g')"
    if listed:
        marked = f"regexp_replace({marked}, '(^|[ ' || chr(1) || '])({listed})\\.' || chr(1), '\\1\\2. ', 'g')"
    return f"list_filter(list_transform(string_split({marked}, chr(1)), lambda s: trim(s)), lambda s: s <> '')"


def complete(s: str = "sentence") -> str:
    words = f"len(list_filter(string_split_regex({s}, '[ \\t]+'), lambda x: x <> ''))"
    letters = f"length(regexp_replace({s}, '[^\\p{{L}}]', '', 'g'))"
    return f"""(regexp_matches({s}, '^["''«(]?[\\p{{Lu}}0-9]') AND regexp_matches({s}, '[.!?]["''»)]?$') AND {words} >= 3 AND {letters} * 1000000 >= 600000 * length({s}))"""


def line_rows(src: str = "documents", key: str = "doc_id", name: str = "ln", extra: str = "") -> str:
    """CTE ``name(key, line_no, line)`` of the lines of ``src(key, text)``."""
    return f"{name} AS (SELECT {key}{extra}, CAST(i - 1 AS INT) AS line_no, l[i] AS line FROM (SELECT {key}{extra}, string_split(text, chr(10)) AS l FROM {src}) d, LATERAL (SELECT unnest(range(1, len(l) + 1)) AS i))"


CANDIDATE = "regexp_matches(line, '[.!?]') AND regexp_matches(line, '\\p{L}{2}')"


def sentence_rows(src: str, key: str, name: str = "sent", extra: str = "", listed: str | None = None, pieces: str | None = None) -> str:
    """CTE ``name(key, line_no, sent_no, sentence)`` of the sentences of ``src(key, line_no, line)``."""
    cut = pieces or split_sentences(listed=listed)
    return f"{name} AS (SELECT {key}{extra}, line_no, CAST(i - 1 AS INT) AS sent_no, s[i] AS sentence FROM (SELECT {key}{extra}, line_no, {cut} AS s FROM {src}) d, LATERAL (SELECT unnest(range(1, len(s) + 1)) AS i))"


def letters_key(key: str) -> str:
    return f"coalesce({LETTERS_KEY}, 'null|' || {key})"


def crawled(rounds: int, budget: str, order: str = "precedence", expand: str = "all", tolerance: int | None = None, per_host: str | None = None, preferred: str | None = None, blacklist: tuple[int, int] | None = None, name: str = "log", seeds: str = "seeds", relevant: str = "relevant", edges: str = "edges") -> str:
    """CTEs of a crawl in unrolled rounds that end in ``name(page_id, round, depth, precedence, misses, relevant)``.

    Needs ``seeds(page_id)``, ``relevant(page_id)``, ``edges(src_id, dst_id)``, and ``hosts(page_id, host, useful, total)`` for limits by site."""
    turn = ("precedence, " if order == "precedence" else "") + "depth, md5(CAST(page_id AS VARCHAR)), page_id"
    p, out = name, []
    link = f"(SELECT DISTINCT src_id, dst_id FROM {edges})"
    if expand == "relevant_same_host":
        link = f"(SELECT DISTINCT src_id, dst_id FROM {edges} JOIN hosts a ON a.page_id = src_id JOIN hosts b ON b.page_id = dst_id WHERE a.host = b.host)"
    out.append(f"{p}_e AS MATERIALIZED {link}")
    out.append(f"{p}_w0 AS (SELECT DISTINCT page_id, 0 AS precedence, 0 AS depth, 0 AS misses FROM {seeds})")
    out.append(f"{p}_g0 AS (SELECT CAST(NULL AS BIGINT) AS page_id, 0 AS round, 0 AS depth, 0 AS precedence, 0 AS misses, false AS relevant, false AS pref WHERE false)")
    first = f"page_id IN (SELECT page_id FROM {preferred or relevant})"
    opened = ["true"]
    if expand != "all":
        opened.append("t.relevant")
    if tolerance is not None:
        opened.append(f"t.misses <= {tolerance}")
    for r in range(1, rounds + 1):
        ready = f"{p}_w{r - 1}"
        if per_host:
            ready = f"(SELECT * EXCLUDE (hk) FROM (SELECT w.*, row_number() OVER (PARTITION BY host ORDER BY {turn.replace('page_id', 'w.page_id')}) AS hk FROM {p}_w{r - 1} w LEFT JOIN hosts USING (page_id)) WHERE hk <= {per_host})"
        out.append(
            f"{p}_t{r} AS MATERIALIZED (SELECT page_id, {r} AS round, depth, precedence, CASE WHEN rel THEN 0 ELSE misses + 1 END AS misses, rel AS relevant, pref FROM "
            f"(SELECT *, page_id IN (SELECT page_id FROM {relevant}) AS rel, {first} AS pref FROM {ready} ORDER BY {turn} LIMIT ({budget})))"
        )
        out.append(f"{p}_g{r} AS MATERIALIZED (SELECT * FROM {p}_g{r - 1} UNION ALL SELECT * FROM {p}_t{r})")
        black = ""
        if blacklist:
            least, pages = blacklist
            out.append(f"{p}_b{r} AS MATERIALIZED (SELECT host FROM {p}_g{r} JOIN hosts USING (page_id) GROUP BY host HAVING count(*) >= {pages} AND sum(useful) * 1000000 // greatest(sum(total), 1) < {least})")
            black = f" AND page_id NOT IN (SELECT page_id FROM hosts WHERE host IN (SELECT host FROM {p}_b{r}))"
        out.append(
            f"{p}_w{r} AS MATERIALIZED (SELECT page_id, min(precedence) AS precedence, min(depth) AS depth, min(misses) AS misses FROM (SELECT page_id, precedence, depth, misses FROM {p}_w{r - 1} UNION ALL "
            f"SELECT e.dst_id, CASE WHEN t.pref THEN 0 ELSE 1 END, t.depth + 1, t.misses FROM {p}_t{r} t JOIN {p}_e e ON e.src_id = t.page_id WHERE {' AND '.join(opened)}) WHERE page_id NOT IN (SELECT page_id FROM {p}_g{r}){black} GROUP BY page_id)"
        )
    out.append(f"{name} AS MATERIALIZED (SELECT page_id, round, depth, precedence, misses, relevant FROM {p}_g{rounds})")
    return ",\n".join(out)


LINKS = """links AS (SELECT page_id, url, g.i - 1 AS ordinal, l[g.i] AS href FROM (SELECT page_id, url, regexp_extract_all(html, '<a [^>]*href="([^"]*)"', 1) AS l FROM pages) p, LATERAL (SELECT unnest(range(1, len(l) + 1)) AS i) g)"""
TEXT_LINK = f"NOT regexp_matches(lower(regexp_replace(href, '[?#].*$', '', 'g')), '{MEDIA}') AND NOT regexp_matches(href, '^(mailto|javascript|tel):')"
EDGES = f"""{LINKS},
own AS (SELECT page_id, {PATH_LANG} AS lang FROM pages),
place AS (SELECT page_id, lang, row_number() OVER (ORDER BY page_id) - 1 AS k_all, row_number() OVER (PARTITION BY lang ORDER BY page_id) - 1 AS k_lang FROM own),
sizes AS (SELECT lang, count(*) AS n_lang FROM own GROUP BY lang),
lk AS (SELECT page_id AS src_id, own.lang, n_lang, (SELECT count(*) FROM own) AS n_all, md5(url || '|' || href || '|' || CAST(ordinal AS VARCHAR)) AS t FROM links JOIN own USING (page_id) JOIN sizes ON own.lang = sizes.lang),
sl AS (SELECT src_id, lang, substr(t, 9, 1) < '8' AS near, CAST('0x' || substr(t, 1, 8) AS BIGINT) AS v, n_lang, n_all FROM lk),
edges AS (SELECT src_id, p.page_id AS dst_id FROM sl JOIN place p ON sl.near AND p.lang = sl.lang AND p.k_lang = v % n_lang
 UNION ALL SELECT src_id, p.page_id FROM sl JOIN place p ON NOT sl.near AND p.k_all = v % n_all)"""
SEEDS = f"""sites AS (SELECT host, sum(links) AS links, min(page_id) AS page_id, regexp_extract(host, '([a-z]+)$', 1) AS tld FROM (SELECT page_id, {HOST} AS host, len(regexp_extract_all(html, '<a [^>]*href="([^"]*)"', 1)) AS links FROM pages) GROUP BY host),
seeds AS (SELECT tld, host, page_id FROM (SELECT *, row_number() OVER (PARTITION BY tld ORDER BY links DESC, host) AS k FROM sites) WHERE k <= 1)"""
