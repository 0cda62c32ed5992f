"""DuckDB SQL for the registered queries, built from the same fixed values as the operators."""

from __future__ import annotations

from webcorpus.functions.text import ENTITIES, NOTHING, SPACES, SUFFIXES
from webcorpus.operators.baselines import TAGS
from webcorpus.operators.blocks import NOTICE
from webcorpus.operators.language import STOPWORDS
from webcorpus.operators.links import LANGUAGE_HINTS

ARTICLE = r"(?is)<article[^>]*>(.*?)(?:</article>|$)"
PAGE_LANG = r'(?i)<html[^>]*\slang="([^"]*)"'

def lit(s: str) -> str:
    return "'" + s.replace("'", "''") + "'"


def _clean(x: str) -> str:
    for name, char in ENTITIES:
        x = f"replace({x}, {lit(name)}, {lit(char)})"
    x = f"translate({x}, {lit(SPACES)}, {lit(' ' * len(SPACES))})"
    for c in NOTHING:
        x = f"replace({x}, {lit(c)}, '')"
    return f"trim(regexp_replace({x}, '[ \\t\\r\\n\\f]+', ' ', 'g'), ' ')"


def _words(x: str) -> str:
    return f"len(list_filter(string_split({x}, ' '), lambda w: w <> ''))"


def _pieces(html: str) -> str:
    """Rows (page_id, pos, tag, text, words, link_words) of a page expression."""
    for pattern in (r"(?is)<script[^>]*>.*?</script>", r"(?is)<style[^>]*>.*?</style>", r"(?s)<!--.*?-->"):
        html = f"regexp_replace({html}, {lit(pattern)}, '', 'g')"
    html = f"regexp_replace({html}, {lit(r'(?i)<(p|h[1-6]|li|title|footer|div)(?:\s[^>]*)?>')}, chr(1) || '\\1' || chr(2), 'g')"
    html = f"regexp_replace({html}, {lit(r'(?i)</?(?:p|h[1-6]|li|title|footer|div|br|ul|ol|nav|article|body|head|html|meta)(?:\s[^>]*)?/?>')}, chr(1) || chr(2), 'g')"
    html = f"regexp_replace({html}, {lit(r'(?i)<a(?:\s[^>]*)?>')}, ' ' || chr(3), 'g')"
    html = f"regexp_replace({html}, '(?i)</a>', chr(4) || ' ', 'g')"
    html = f"regexp_replace({html}, '(?s)<[^>]*>', '', 'g')"
    links = "array_to_string(regexp_extract_all(body, chr(3) || '([^' || chr(4) || ']*)', 1), ' ')"
    clean = _clean("replace(replace(body, chr(3), ''), chr(4), '')")
    return f"""
SELECT page_id, pos, tag, text, {_words('text')} AS words, {_words(_clean(links))} AS link_words FROM (
  SELECT page_id, pos, tag, body, {clean} AS text FROM (
    SELECT page_id, pos, lower(split_part(piece, chr(2), 1)) AS tag, CASE WHEN contains(piece, chr(2)) THEN substr(piece, strpos(piece, chr(2)) + 1) ELSE piece END AS body FROM (
      SELECT page_id, generate_subscripts(ps, 1) AS pos, unnest(ps) AS piece FROM (SELECT page_id, string_split({html}, chr(1)) AS ps FROM pages)))) WHERE text <> ''"""


def blocks(html: str, strategy: str = "frame") -> str:
    """Rows (page_id, pos, type, crawlinfo, text, words, link_words)."""
    density = lambda p: f"coalesce({p}link_words / {p}words, 0)"
    short = f"CASE WHEN {density('p_')} <= 0.555556 THEN words <= 16 AND coalesce(n_words, 0) <= 15 AND coalesce(p_words, 0) <= 4 ELSE words <= 40 AND coalesce(n_words, 0) <= 17 END"
    bad = f"(({density('')} > 0.333333 OR {short}) AND tag <> 'title' AND NOT regexp_full_match(tag, 'h[1-6]'))"
    kind = "CASE WHEN tag = 'title' THEN 'title' WHEN regexp_full_match(tag, 'h[1-6]') THEN 'heading' WHEN tag = 'li' THEN 'listitem' END"
    if strategy == "alignment":
        bad = f"({bad} OR (words < 5 AND {kind} IS NULL) OR regexp_matches(text, {lit(NOTICE)}))"
    return f"""
SELECT page_id, pos, {kind} AS type, CASE WHEN {bad} THEN 'boilerplate' END AS crawlinfo, text, words, link_words FROM (
  SELECT *, lag(words) OVER w AS p_words, lag(link_words) OVER w AS p_link_words, lead(words) OVER w AS n_words FROM ({_pieces(html)}) WINDOW w AS (PARTITION BY page_id ORDER BY pos))"""


def boilerplate_report(strategy: str) -> str:
    return f"""
WITH good AS (SELECT DISTINCT page_id, text FROM ({_pieces(f"regexp_extract(html, {lit(ARTICLE)}, 1)")})),
judged AS (SELECT regexp_extract(p.html, {lit(PAGE_LANG)}, 1) AS lang, g.text IS NOT NULL AS is_good, b.crawlinfo IS NOT NULL AS is_marked
  FROM ({blocks('html', strategy)}) b JOIN pages p USING (page_id) LEFT JOIN good g ON g.page_id = b.page_id AND g.text = b.text WHERE b.type IS NULL OR b.type <> 'title')
SELECT lang, count(*) AS paragraphs, count(*) FILTER (is_good AND is_marked) AS good_lost, count(*) FILTER (NOT is_good AND NOT is_marked) AS bad_missed,
  round((count(*) FILTER (is_good AND is_marked) + count(*) FILTER (NOT is_good AND NOT is_marked)) / count(*), 6) AS error_rate FROM judged GROUP BY lang"""


def _grams(rows: str, keys: str) -> str:
    return f"""SELECT {keys}, gram, count(*) AS k FROM (SELECT {keys}, unnest(list_transform(generate_series(1, greatest(length(t) - 2, 1)), lambda i: substr(t, i, 3))) AS gram
  FROM (SELECT {keys}, ' ' || regexp_replace(lower(text), '[^\\p{{L}}]+', ' ', 'g') || ' ' AS t FROM {rows})) WHERE trim(gram, ' ') <> '' GROUP BY {keys}, gram"""


def paragraph_language(without_worst: bool = False) -> str:
    final = "marked"
    more = ""
    if without_worst:
        more = """, worst AS (SELECT lang, doc_id FROM (SELECT lang, doc_id, row_number() OVER (PARTITION BY lang ORDER BY count(*) FILTER (lang IS DISTINCT FROM lang_pred) DESC, doc_id) AS r FROM marked GROUP BY lang, doc_id) WHERE r = 1),
rest AS (SELECT * FROM marked ANTI JOIN worst USING (lang, doc_id))"""
        final = "rest"
    return f"""
WITH counts AS ({_grams('documents', 'lang')}),
ranked AS (SELECT *, sum(k) OVER (PARTITION BY lang) AS total, row_number() OVER (PARTITION BY lang ORDER BY k DESC, gram) AS place FROM counts),
model AS (SELECT lang, gram, ln((k + 1.0) / (total + 1500.0)) - ln(1.0 / (total + 1500.0)) AS gain FROM ranked WHERE place <= 1500),
floors AS (SELECT DISTINCT lang, ln(1.0 / (total + 1500.0)) AS floor FROM ranked),
lines AS (SELECT doc_id, lang, generate_subscripts(ls, 1) - 1 AS pos, unnest(ls) AS text FROM (SELECT doc_id, lang, string_split(text, chr(10)) AS ls FROM documents)),
full_lines AS (SELECT * FROM lines WHERE trim(text, ' ') <> ''),
found AS ({_grams('full_lines', 'doc_id, pos')}),
sizes AS (SELECT doc_id, pos, sum(k) AS size FROM found GROUP BY doc_id, pos),
won AS (SELECT doc_id, pos, lang, sum(k * gain) AS won FROM found JOIN model USING (gram) GROUP BY doc_id, pos, lang),
scored AS (SELECT s.doc_id, s.pos, f.lang, round(size * floor + coalesce(won, 0), 6) AS score FROM sizes s CROSS JOIN floors f LEFT JOIN won w ON w.doc_id = s.doc_id AND w.pos = s.pos AND w.lang = f.lang),
best AS (SELECT doc_id, pos, lang AS lang_pred FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, pos ORDER BY score DESC, lang) AS r FROM scored) WHERE r = 1),
marked AS (SELECT l.doc_id, l.lang, b.lang_pred FROM full_lines l LEFT JOIN best b USING (doc_id, pos)){more}
SELECT lang, count(*) AS paragraphs, count(*) FILTER (lang IS DISTINCT FROM lang_pred) AS errors, round(1 - count(*) FILTER (lang IS DISTINCT FROM lang_pred) / count(*), 6) AS accuracy FROM {final} GROUP BY lang"""


def stopword_votes() -> str:
    votes = " UNION ALL ".join(f"SELECT doc_id, lang, {lit(code)} AS code, len(list_filter(w, lambda x: list_contains({words!r}, x))) AS v FROM t" for code, words in STOPWORDS.items())
    return f"""WITH t AS (SELECT doc_id, lang, string_split_regex(lower(text), '[^\\p{{L}}]+') AS w FROM documents), votes AS ({votes}),
best AS (SELECT lang, code AS lang_pred FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY v DESC, code) AS r FROM votes) WHERE r = 1)
SELECT lang, lang_pred, count(*) AS n FROM best GROUP BY ALL"""


_TOKENS = r"regexp_extract_all(lower({}), '([\p{{L}}\p{{N}}]+)', 1)"


def _runs(rows: str, keys: str) -> str:
    """Rows (keys, term): words and pairs of words of rows (keys, w)."""
    return f"SELECT {keys}, unnest(w) AS term FROM {rows} UNION ALL SELECT {keys}, unnest(list_transform(generate_series(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1])) AS term FROM {rows}"


def domain_definition() -> str:
    return r"""
WITH words AS (SELECT item_id, regexp_extract_all(lower(text), '([\p{L}\p{N}]+)', 1) AS w FROM benchmark),
single AS (SELECT term, min(sub) AS sub FROM (SELECT item_id % 4 AS sub, unnest(w) AS term FROM words) WHERE length(term) >= 6 GROUP BY term),
doc_words AS (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '([\p{L}\p{N}]+)', 1)) AS term FROM documents),
freq AS (SELECT term, count(*) AS df FROM doc_words JOIN single USING (term) GROUP BY term),
one AS (SELECT CASE WHEN df IS NULL THEN 10.0 ELSE greatest(1.0, floor(10.0 / df + 0.5)) END::DOUBLE AS weight, term, sub::VARCHAR AS subdomain FROM single LEFT JOIN freq USING (term) WHERE coalesce(df, 0) * 20 <= (SELECT count(*) FROM documents)),
bigrams AS (SELECT item_id % 4 AS sub, unnest(list_transform(generate_series(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1])) AS term FROM words),
two AS (SELECT 3.0::DOUBLE AS weight, term, min(sub)::VARCHAR AS subdomain FROM bigrams WHERE length(term) >= 10 GROUP BY term),
domain AS (SELECT * FROM one UNION ALL SELECT * FROM two)"""


def domain_scores() -> str:
    return domain_definition() + r""",
tokens AS (SELECT doc_id, regexp_extract_all(lower(text), '([\p{L}\p{N}]+)', 1) AS w FROM documents),
seen AS (SELECT doc_id, unnest(w) AS term FROM tokens UNION ALL SELECT doc_id, unnest(list_transform(generate_series(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1])) AS term FROM tokens),
counts AS (SELECT doc_id, term, weight, subdomain, count(*) AS n FROM seen JOIN domain USING (term) GROUP BY ALL),
scores AS (SELECT doc_id, sum(n * weight) AS p, count(DISTINCT term) AS m FROM counts GROUP BY doc_id)"""


def _stem(word: str, lang: str) -> str:
    cases = " ".join(f"WHEN '{code}' THEN regexp_replace({word}, '^(.{{3,}}?)(?:{'|'.join(ends)})$', '\\1')" for code, ends in SUFFIXES.items())
    return f"CASE {lang} {cases} ELSE {word} END"


def domain_scores_stemmed() -> str:
    return domain_definition() + f""",
stem_terms AS (SELECT array_to_string(list_transform(string_split(term, ' '), lambda x: {_stem('x', "'en'")}), ' ') AS term, max(weight) AS weight FROM domain GROUP BY 1),
stem_words AS (SELECT doc_id, list_transform({_TOKENS.format('text')}, lambda x: {_stem('x', 'lang')}) AS w FROM documents)
SELECT doc_id, sum(weight) AS p, count(DISTINCT term) AS m FROM ({_runs('stem_words', 'doc_id')}) JOIN stem_terms USING (term) GROUP BY doc_id"""


TRUTH = "truth AS (SELECT DISTINCT doc_id FROM documents d, benchmark b WHERE contains(d.text, b.text))"

LINKS = rf"""
WITH raw AS (SELECT page_id AS src, url, regexp_extract_all(html, {lit(r'(?is)<a\s[^>]*href="([^"]*)"[^>]*>(.*?)</a>')}, 1) AS hs, regexp_extract_all(html, {lit(r'(?is)<a\s[^>]*href="([^"]*)"[^>]*>(.*?)</a>')}, 2) AS aa FROM pages),
flat AS (SELECT src, url, len(hs) AS n_links, generate_subscripts(hs, 1) AS n, regexp_replace(unnest(hs), '#.*$', '') AS h, unnest(aa) AS a FROM raw),
links AS (SELECT src, n, n_links, CASE WHEN regexp_matches(h, '^[a-z]+://') THEN h WHEN starts_with(h, '/') THEN regexp_extract(url, '^([a-z]+://[^/?#]+)', 1) || h ELSE regexp_extract(url, '^([a-z]+://[^?#]*/)', 1) || h END AS dst,
  trim({"".join("replace(" for _ in ENTITIES)}regexp_replace(a, '<[^>]*>', '', 'g'){"".join(f", {lit(n)}, {lit(c)})" for n, c in ENTITIES)}, ' ') AS anchor FROM flat)"""

SITES = f"""SELECT host, string_agg(lang, ',' ORDER BY lang) AS langs FROM (SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(html, {lit(PAGE_LANG)}, 1) AS lang FROM pages) WHERE lang <> '' GROUP BY host HAVING count(*) >= 2"""

NEARDUP = r"""
WITH ls AS (SELECT doc_id AS id, unnest(string_split(text, chr(10))) AS t FROM documents),
lists AS (SELECT DISTINCT id, md5(trim(regexp_replace(t, '\s+', ' ', 'g'))) AS h FROM ls WHERE trim(t, ' ') <> ''),
digests AS (SELECT id, md5(string_agg(h, ',' ORDER BY h)) AS d, count(*) AS n FROM lists GROUP BY id),
members AS (SELECT id, min(id) OVER (PARTITION BY d, n) AS rep, n FROM digests),
reps AS (SELECT l.id, l.h, m.n FROM lists l JOIN members m ON m.id = l.id AND m.rep = l.id),
shared AS (SELECT x.id AS a, y.id AS b, x.n AS n_a, y.n AS n_b, least(x.n, y.n) AS shortest, count(*) AS shared FROM reps x JOIN reps y ON x.h = y.h AND x.id < y.id GROUP BY ALL),
pairs AS (SELECT * FROM shared WHERE shared * 5 > shortest * 4)"""

DROPPED = r""",
toks AS (SELECT doc_id AS id, len(string_split(trim(regexp_replace(text, '\s+', ' ', 'g'), ' '), ' ')) AS t FROM documents),
losing AS (SELECT DISTINCT CASE WHEN (n_a, ta.t, -a) > (n_b, tb.t, -b) THEN b ELSE a END AS id FROM pairs JOIN toks ta ON ta.id = a JOIN toks tb ON tb.id = b),
dropped AS (SELECT id FROM members WHERE id <> rep UNION SELECT id FROM losing)"""

ASSETS = f"""WITH hrefs AS (SELECT DISTINCT page_id, regexp_extract(regexp_replace(unnest(regexp_extract_all(html, {lit(r'(?i)<a\s[^>]*href="([^"]*)"')}, 1)), '[?#].*$', ''), '([^/]*)$', 1) AS asset FROM pages),
assets AS (SELECT * FROM hrefs WHERE asset <> ''),
freqs AS (SELECT asset, count(*) AS freq FROM assets GROUP BY asset)"""

DENSITY = """,
hist AS (SELECT freq, count(*) AS assets FROM freqs GROUP BY freq),
med AS (SELECT median(freq) AS med FROM freqs),
mad AS (SELECT median(abs(freq - med)) AS mad FROM freqs, med),
bw AS (SELECT coalesce(CASE WHEN mad > 0 THEN mad / 0.6745 WHEN sd > 0 THEN sd END * pow(4.0 / (3 * total), 0.2), 1.0) AS h, total FROM mad, (SELECT stddev_pop(freq) AS sd, count(*) AS total FROM freqs)),
near AS (SELECT freq, assets, h, total, unnest(generate_series(greatest(freq - ceil(h * 8)::BIGINT - 1, 1), freq + ceil(h * 8)::BIGINT + 1))::INT AS x FROM hist, bw),
dens AS (SELECT x, sum(CASE WHEN abs((x - freq) / h) <= 8 THEN assets * exp(-((x - freq) / h) * ((x - freq) / h) / 2) ELSE 0 END) / max(total * h * sqrt(2 * pi())) AS density FROM near GROUP BY x)"""

VALLEY = """,
sides AS (SELECT x, density, lag(density) OVER (ORDER BY x) AS before, lead(density) OVER (ORDER BY x) AS after FROM dens),
peak AS (SELECT x AS mode FROM dens ORDER BY density DESC, x LIMIT 1),
valley AS (SELECT min(x) FILTER (x > mode AND density < before AND density <= after) AS threshold FROM sides, peak)"""

FEATURES = f"""
WITH main AS (SELECT * FROM ({blocks('html')}) WHERE crawlinfo IS NULL),
coded AS (SELECT page_id, pos, words, CASE type WHEN 'title' THEN '-2,' WHEN 'heading' THEN '-3,' WHEN 'listitem' THEN '-4,' ELSE '' END || length(text) AS code FROM main),
per AS (SELECT page_id, count(*) AS n_par, sum(words)::BIGINT AS n_tok, string_agg(code, ',' ORDER BY pos) AS fp FROM coded GROUP BY page_id),
features AS (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(html, {lit(PAGE_LANG)}, 1) AS lang, len(list_filter(string_split(regexp_extract(url, '^[a-z]+://[^/?#]+([^?#]*)', 1), '/'), lambda x: x <> '')) AS depth, n_par, n_tok, fp FROM pages JOIN per USING (page_id))"""

_CANDIDATES = "(SELECT x.page_id AS a, y.page_id AS b, least(x.n_par, y.n_par) / greatest(x.n_par, y.n_par) AS rp, least(x.n_tok, y.n_tok) / greatest(x.n_tok, y.n_tok) AS rt FROM features x JOIN features y ON x.host = y.host AND abs(x.depth - y.depth) <= 1 WHERE x.lang = 'en' AND y.lang = 'de')"

FUNNEL = f""",
cand AS (SELECT * FROM {_CANDIDATES}),
n AS (SELECT count(*) AS n, count(*) FILTER (lang = 'en') AS e FROM features WHERE lang IN ('en', 'de'))
SELECT 'all' AS step, (n * (n - 1) // 2)::BIGINT AS pairs FROM n UNION ALL SELECT 'language', e * (n - e) FROM n UNION ALL SELECT 'site and depth', count(*) FROM cand UNION ALL SELECT 'ratios', count(*) FILTER (rp > 0.6 AND rt > 0.6) FROM cand"""

ASSET_PAIRS = f""",
crit AS (SELECT page_id, asset FROM assets JOIN freqs USING (asset), valley WHERE freq * 10 <= (SELECT count(*) FROM pages) AND (threshold IS NULL OR freq <= threshold)),
sizes AS (SELECT page_id, count(*) AS n FROM crit GROUP BY page_id),
joint AS (SELECT a, b, count(*) AS shared FROM {_CANDIDATES} c JOIN crit x ON x.page_id = a JOIN crit y ON y.page_id = b AND y.asset = x.asset WHERE rp > 0.6 AND rt > 0.6 GROUP BY a, b)
SELECT a, b, shared, round(shared / (sa.n + sb.n - shared), 9) AS jaccard FROM joint JOIN sizes sa ON sa.page_id = a JOIN sizes sb ON sb.page_id = b WHERE shared / (sa.n + sb.n - shared) > 0.5"""

CATEGORIES = """
WITH RECURSIVE edges AS (
  SELECT 'root' AS parent, lower(r_name) AS child FROM region UNION SELECT lower(r_name), lower(n_name) FROM nation JOIN region ON n_regionkey = r_regionkey
  UNION SELECT 'root', lower(p_type) FROM part UNION SELECT lower(p_type), lower(p_brand) FROM part UNION SELECT lower(r_name), 'root' FROM region),
tree AS (SELECT 'root' AS category, 0 AS depth UNION SELECT child, depth + 1 FROM tree JOIN edges ON parent = category WHERE depth < 2)"""

TERMS = r""",
titles AS (SELECT p_partkey AS article, lower(p_brand) AS category, p_partkey % 31 = 0 AS is_redirect, CASE WHEN p_partkey % 17 = 0 THEN 'List of ' || p_name WHEN p_partkey % 19 = 0 THEN p_name || ' (disambiguation)' WHEN p_partkey % 23 = 0 THEN upper(p_name)
  WHEN p_partkey % 29 = 0 THEN array_to_string(list_transform(string_split(p_name, ' '), lambda x: upper(x[1]) || lower(substr(x, 2))), ' ') ELSE p_name END || ' ' || p_partkey AS title FROM part),
terms AS (SELECT DISTINCT article, title AS term FROM titles JOIN (SELECT DISTINCT category FROM tree) USING (category) WHERE NOT is_redirect
  AND NOT regexp_matches(lower(title), '\(disambiguation\)\s*$') AND NOT regexp_matches(lower(title), '^(list|lists|index|outline) of ')
  AND NOT (regexp_matches(title, '\p{Lu}') AND NOT regexp_matches(title, '\p{Ll}')) AND NOT regexp_matches(title, '^\S+.*\s\p{Lu}'))"""

TRANSLATED = """,
langs(lang, m) AS (VALUES ('de', 2), ('fr', 3), ('es', 5)),
translated AS (SELECT DISTINCT lang, reverse(p_name) || ' ' || lang || ' ' || p_partkey AS term, t.term AS en_term FROM part JOIN langs ON p_partkey % m = 0 JOIN terms t ON t.article = p_partkey)"""

RESCORED = """,
good AS (SELECT term FROM counts LEFT JOIN (SELECT doc_id, 1 AS t FROM truth) USING (doc_id) GROUP BY term HAVING count(t) * 5 >= count(*)),
again AS (SELECT doc_id, sum(n * weight) AS p, count(DISTINCT term) AS m FROM counts JOIN good USING (term) GROUP BY doc_id)
SELECT 'all terms' AS terms, count(*) AS kept, count(t.doc_id) AS hits FROM scores LEFT JOIN truth t USING (doc_id) WHERE p > 5 AND m > 3
UNION ALL SELECT 'kept terms', count(*), count(t.doc_id) FROM again LEFT JOIN truth t USING (doc_id) WHERE p > 5 AND m > 3"""

SEARCHED = """,
single_words AS (SELECT DISTINCT term FROM domain WHERE NOT contains(term, ' ')),
numbered AS (SELECT term, row_number() OVER (ORDER BY md5(term), term) - 1 AS t FROM single_words),
picks AS (SELECT q AS query, (q * 7919 + j * 104729) % (SELECT count(*) FROM single_words) AS t FROM range(100) a(q), range(3) b(j)),
wanted AS (SELECT DISTINCT query, term FROM picks JOIN numbered USING (t)),
found AS (SELECT query, doc_id, count(*) AS n FROM doc_words JOIN wanted USING (term) GROUP BY ALL)
SELECT query, rank, doc_id FROM (SELECT query, doc_id, row_number() OVER (PARTITION BY query ORDER BY n DESC, doc_id) AS rank FROM found) WHERE rank <= 10"""

SOURCES = f""",
seqs AS (SELECT page_id, array_to_string(list_transform(regexp_extract_all(lower(html), '<([a-z0-9]+)', 1), lambda x: chr((coalesce(list_position({list(TAGS)!r}, x), 0) + 64)::INT)), '') AS s FROM pages)
SELECT a, b, round(levenshtein(x.s, y.s) / greatest(length(x.s), length(y.s), 1), 9) AS distance FROM {_CANDIDATES} c JOIN seqs x ON x.page_id = a JOIN seqs y ON y.page_id = b"""


def _unescaped(x: str) -> str:
    for name, char in ENTITIES:
        x = f"replace({x}, {lit(name)}, {lit(char)})"
    return x


PAGE_SCORES = f""",
planted AS (SELECT page_id, array_to_string(list_slice({_TOKENS.format(f"regexp_replace(regexp_extract(html, {lit(ARTICLE)}, 1), '(?s)<[^>]*>', ' ', 'g')")}, 1, 5), ' ') AS t FROM pages WHERE page_id % 2 = 0),
zones AS (
  SELECT page_id, 10 AS zw, {_unescaped("regexp_extract(html, '(?is)<title[^>]*>(.*?)</title>', 1)")} AS t FROM pages
  UNION ALL SELECT page_id, zw, t FROM planted, (VALUES (4), (2)) AS v(zw)
  UNION ALL SELECT page_id, 1, string_agg(text, ' ' ORDER BY pos) FROM ({blocks('html')}) WHERE crawlinfo IS NULL AND (type IS NULL OR type <> 'title') GROUP BY page_id),
zone_words AS (SELECT page_id, zw, {_TOKENS.format('t')} AS w FROM zones),
zone_seen AS ({_runs('zone_words', 'page_id, zw')}),
page_scores AS (SELECT page_id, sum(weight * zw) AS p, count(DISTINCT CASE WHEN zw = 1 THEN term END) AS m FROM zone_seen JOIN domain USING (term) GROUP BY page_id)"""


def _hint(lang: str) -> str:
    return f"regexp_matches(lower(anchor), {lit(chr(40) + '?:^|[^' + chr(92) + 'p{L}])(?:' + '|'.join(LANGUAGE_HINTS[lang]) + ')(?:[^' + chr(92) + 'p{L}]|$)')})"


_A = r'(?is)<a\s[^>]*href="[^"]*"[^>]*>.*?</a>'
_BARE = _unescaped("regexp_replace(x, '(?s)<[^>]*>', ' ', 'g')")
LINK_SCORES = f""",
{LINKS.strip().removeprefix('WITH ')},
gaps AS (SELECT page_id, generate_subscripts(gs, 1) AS g, unnest(gs) AS x FROM (SELECT page_id, string_split_regex(html, {lit(_A)}) AS gs FROM pages)),
gap_words AS (SELECT page_id, g, list_filter(string_split_regex({_BARE}, '\\s+'), lambda w: w <> '') AS w FROM gaps),
framed AS (SELECT l.src, l.n, l.dst, l.anchor, array_to_string(b.w[-5:], ' ') || ' ' || l.anchor || ' ' || array_to_string(a.w[1:5], ' ') AS context
  FROM links l JOIN gap_words b ON b.page_id = l.src AND b.g = l.n JOIN gap_words a ON a.page_id = l.src AND a.g = l.n + 1),
framed_words AS (SELECT src, n, {_TOKENS.format('context')} AS w FROM framed),
framed_seen AS ({_runs('framed_words', 'src, n')}),
around AS (SELECT src, n, sum(weight) AS around FROM framed_seen JOIN domain USING (term) GROUP BY src, n),
page_langs AS (SELECT page_id AS src, regexp_extract(html, {lit(PAGE_LANG)}, 1) AS lang FROM pages),
link_scores AS (SELECT f.src, f.n - 1 AS pos, dst, CASE WHEN (lang = 'en' AND {_hint('de')}) OR (lang = 'de' AND {_hint('en')}) THEN 1e6 ELSE 0 END + coalesce(s.p, 0) / count(*) OVER (PARTITION BY f.src) + coalesce(around, 0) AS score
  FROM framed f JOIN page_langs USING (src) LEFT JOIN page_scores s ON s.page_id = f.src LEFT JOIN around r ON r.src = f.src AND r.n = f.n)"""

TOPIC_FEATURES = f""",
main AS (SELECT * FROM ({blocks('html')}) WHERE crawlinfo IS NULL),
main_words AS (SELECT page_id, pos, {_TOKENS.format('text')} AS w FROM main),
main_seen AS ({_runs('main_words', 'page_id, pos')}),
on_topic AS (SELECT DISTINCT page_id, pos, true AS t FROM main_seen SEMI JOIN domain USING (term)),
coded AS (SELECT page_id, pos, CASE type WHEN 'title' THEN '-2,' WHEN 'heading' THEN '-3,' WHEN 'listitem' THEN '-4,' ELSE '' END || CASE WHEN t THEN '-5,' ELSE '' END || length(text) AS code FROM main LEFT JOIN on_topic USING (page_id, pos)),
per AS (SELECT page_id, string_agg(code, ',' ORDER BY pos) AS fp FROM coded GROUP BY page_id)"""

ROBOTS = """
WITH parts AS (SELECT url, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^[a-z]+://[^/?#]+([^#]*)', 1) AS path FROM pages),
folders AS (SELECT *, regexp_extract(path, '^(/[^/?]*)', 1) AS folder FROM parts),
denied AS (SELECT host, arg_min(folder, path) AS prefix FROM folders GROUP BY host),
allowed AS (SELECT host, max(path) AS prefix FROM folders JOIN denied USING (host) WHERE folder = prefix GROUP BY host),
rules AS (SELECT * FROM (SELECT host, prefix, false AS allow FROM denied UNION ALL SELECT host, prefix, true FROM allowed) WHERE prefix <> ''),
hits AS (SELECT url, allow, row_number() OVER (PARTITION BY url ORDER BY length(prefix) DESC, allow DESC) AS r FROM folders JOIN rules USING (host) WHERE starts_with(CASE WHEN path = '' THEN '/' ELSE path END, prefix))
SELECT DISTINCT url FROM pages WHERE url NOT IN (SELECT url FROM hits WHERE r = 1 AND NOT allow)"""

_NAMED = " UNION ALL ".join(f"SELECT url, {lit(x)} AS lang FROM linked WHERE lang <> {lit(x)} AND {_hint(x)}" for x in ("en", "de", "fr", "es"))
SITES_BY_HINTS = f"""{LINKS},
linked AS (SELECT p.url, regexp_extract(html, {lit(PAGE_LANG)}, 1) AS lang, anchor FROM links JOIN pages p ON p.page_id = src UNION ALL SELECT url, regexp_extract(html, {lit(PAGE_LANG)}, 1), 'Deutsch' FROM pages WHERE page_id % 5 = 0),
shown AS (SELECT url, regexp_extract(html, {lit(PAGE_LANG)}, 1) AS lang FROM pages UNION ALL {_NAMED}),
per AS (SELECT DISTINCT regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, lang FROM shown WHERE lang IN ('en', 'de', 'fr', 'es'))
SELECT host, string_agg(lang, ',' ORDER BY lang) AS langs FROM per GROUP BY host HAVING count(*) >= 2"""

_OUTSIDE = "(SELECT p_partkey AS article, url FROM part JOIN pages ON page_id = p_partkey % (SELECT count(*) FROM pages) WHERE p_partkey % 10 = 0)"
KIT = f""",
kit_urls AS (SELECT url FROM {_OUTSIDE} JOIN terms USING (article) WHERE article % {{m}} = 0)
SELECT 'term' AS kind, term AS value FROM translated WHERE lang = '{{lang}}' UNION SELECT 'url', url FROM kit_urls"""
KIT_EN = f""" SELECT 'term' AS kind, term AS value FROM terms UNION SELECT 'url', url FROM {_OUTSIDE} JOIN terms USING (article)"""
SEEDS = f""" SELECT DISTINCT url, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, 1.0::DOUBLE AS score FROM {_OUTSIDE} JOIN terms USING (article)"""

NEARDUP_MULTISET = NEARDUP.replace(
    "lists AS (SELECT DISTINCT id, md5(trim(regexp_replace(t, '\\s+', ' ', 'g'))) AS h FROM ls WHERE trim(t, ' ') <> '')",
    "raw_lists AS (SELECT id, md5(trim(regexp_replace(t, '\\s+', ' ', 'g'))) AS h FROM ls WHERE trim(t, ' ') <> ''), lists AS (SELECT id, h || ':' || row_number() OVER (PARTITION BY id, h) AS h FROM raw_lists)",
)

COMPONENTS = r""",
toks AS (SELECT doc_id AS id, len(string_split(trim(regexp_replace(text, '\s+', ' ', 'g'), ' '), ' ')) AS t FROM documents),
edges AS (SELECT a, b FROM pairs UNION SELECT b, a FROM pairs),
reach AS (SELECT a, b FROM edges UNION SELECT r.a, e.b FROM reach r JOIN edges e ON e.a = r.b),
grouped AS (SELECT a AS id, least(a, min(b)) AS comp FROM reach GROUP BY a),
best AS (SELECT g.id, row_number() OVER (PARTITION BY comp ORDER BY n DESC, t DESC, g.id) AS r FROM grouped g JOIN members m ON m.id = g.id JOIN toks ON toks.id = g.id),
gone AS (SELECT id FROM members WHERE id <> rep UNION SELECT id FROM best WHERE r > 1)"""

MUTUAL = f""",
cand AS (SELECT a, b, abs(x.n_tok - y.n_tok) AS gap FROM {_CANDIDATES} c JOIN features x ON x.page_id = a JOIN features y ON y.page_id = b WHERE rp > 0.6 AND rt > 0.6),
placed AS (SELECT *, row_number() OVER (PARTITION BY a ORDER BY gap, b) AS i, row_number() OVER (PARTITION BY b ORDER BY gap, a) AS j FROM cand)
SELECT a, b, gap FROM placed WHERE i = 1 AND j = 1"""

IMAGES = """WITH assets AS (SELECT page_id, 'logo.png' AS asset FROM pages UNION ALL SELECT page_id, 'banner_' || page_id % 7 || '.png' FROM pages UNION ALL SELECT page_id, 'photo_' || page_id || '_' || k || '.jpg' FROM pages, range(3) r(k) WHERE k < page_id % 4),
freqs AS (SELECT asset, count(*) AS freq FROM assets GROUP BY asset) """

TWINS = f""",
sources AS (SELECT *, (page_id % 7 = 0 AND n_par > 1)::BIGINT AS lost FROM features WHERE lang IN ('en', 'de') AND page_id % 3 = 0),
twins AS (SELECT page_id + 1000000000 AS page_id, host, CASE lang WHEN 'en' THEN 'de' ELSE 'en' END AS lang, CASE WHEN page_id % 13 = 0 THEN 4 ELSE 2 + (page_id // 3) % 2 END AS depth, n_par - lost AS n_par, n_tok - lost * (n_tok // n_par) AS n_tok, page_id AS twin_of FROM sources),
every AS (SELECT page_id, host, lang, depth, n_par, n_tok FROM features UNION ALL SELECT page_id, host, lang, depth, n_par, n_tok FROM twins),
planting AS (SELECT CASE lang WHEN 'de' THEN twin_of ELSE page_id END AS a, CASE lang WHEN 'de' THEN page_id ELSE twin_of END AS b, true AS t FROM twins),
examples AS (SELECT a, b, coalesce(t, false) AS planted FROM {_CANDIDATES.replace('features', 'every')} c LEFT JOIN planting USING (a, b) WHERE rp > 0.6 AND rt > 0.6)"""

TWIN_IMAGES = f""",
shown AS (SELECT page_id, page_id AS own, 0 AS first FROM pages UNION ALL SELECT page_id + 1000000000, page_id, (page_id % 11 = 0)::INT FROM pages WHERE regexp_extract(html, {lit(PAGE_LANG)}, 1) IN ('en', 'de') AND page_id % 3 = 0),
assets AS (SELECT page_id, 'logo.png' AS asset FROM shown UNION ALL SELECT page_id, 'banner_' || own % 7 || '.png' FROM shown UNION ALL SELECT page_id, 'photo_' || own || '_' || k || '.jpg' FROM shown, range(3) r(k) WHERE k < own % 4 AND k >= first),
freqs AS (SELECT asset, count(*) AS freq FROM assets GROUP BY asset)"""

IMAGE_PAIRS = """,
crit AS (SELECT page_id, asset FROM assets JOIN freqs USING (asset), valley WHERE freq * 10 <= (SELECT count(DISTINCT page_id) FROM assets) AND (threshold IS NULL OR freq <= threshold)),
sizes AS (SELECT page_id, count(*) AS n FROM crit GROUP BY page_id),
joint AS (SELECT a, b, count(*) AS shared FROM examples JOIN crit x ON x.page_id = a JOIN crit y ON y.page_id = b AND y.asset = x.asset GROUP BY a, b),
found AS (SELECT a, b, shared, round(shared / (sa.n + sb.n - shared), 9) AS jaccard FROM joint JOIN sizes sa ON sa.page_id = a JOIN sizes sb ON sb.page_id = b WHERE shared / (sa.n + sb.n - shared) > 0.5)"""

IMAGE_RECALL = """,
photos AS (SELECT DISTINCT page_id FROM assets WHERE asset LIKE 'photo%'),
wanted AS (SELECT a, b FROM examples WHERE planted AND a IN (FROM photos) AND b IN (FROM photos)),
n AS (SELECT count(*) AS found, count(w.a) AS hits, (SELECT count(*) FROM wanted) AS truths FROM found f LEFT JOIN wanted w USING (a, b))
SELECT hits, found, truths, round(hits / nullif(found, 0), 6) AS precision, round(hits / nullif(truths, 0), 6) AS recall FROM n"""
