"""DuckDB SQL for the method queries: one chain of common table expressions, composed per query."""

from __future__ import annotations

from pagestream.functions.html import ENTITIES, INLINE
from pagestream.operators.classify import Rule
from pagestream.sources.streams import GOLD_WINDOWS, RULES, TUNING_SHARE

HOST = "lower(regexp_extract({u}, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]*)', 1))"
BASE = "regexp_replace({u}, '[?#].*$', '')"
PLAIN = "regexp_replace({u}, '#.*$', '')"


def host(u: str = "url") -> str:
    return HOST.format(u=u)


def base(u: str = "url") -> str:
    return BASE.format(u=u)


def plain(u: str = "url") -> str:
    return PLAIN.format(u=u)


def query(u: str = "url") -> str:
    return f"regexp_extract({plain(u)}, '\\?(.*)$', 1)"


def path(u: str) -> str:
    return f"regexp_extract({base(u)}, '^[A-Za-z][A-Za-z0-9+.-]*://[^/]*(/.*)$', 1)"


def domain(h: str = "host", labels: int = 2) -> str:
    return f"array_to_string(list_slice(string_split({h}, '.'), -{labels}, -1), '.')"


def decoded(x: str) -> str:
    for entity, char in ENTITIES:
        x = f"replace({x}, '{entity}', '{char.replace(chr(39), chr(39) * 2)}')"
    return x


def title(html: str = "html") -> str:
    return f"trim({decoded(f'''regexp_extract({html}, '(?is)<title[^>]*>(.*?)</title>', 1)''')})"


def cleaned(html: str = "html", marks: bool = False) -> str:
    for pattern in ("(?is)<script[^>]*>.*?</script>", "(?is)<style[^>]*>.*?</style>", "(?s)<!--.*?-->", "(?i)<!doctype[^>]*>"):
        html = f"regexp_replace({html}, '{pattern}', '<x>', 'g')"
    if marks:
        html = f"regexp_replace(regexp_replace({html}, '(?i)<a(\\s[^>]*)?>', chr(57344), 'g'), '(?i)</a>', chr(57345), 'g')"
    return f"regexp_replace({html}, '(?i)</?({'|'.join(INLINE)})(\\s[^>]*)?/?>', '', 'g')"


def pieces(marks: bool = False, html: str = "html") -> str:
    piece = f"trim(regexp_replace({decoded('x')}, '\\s+', ' ', 'g'))"
    visible = "replace(replace(replace(y, chr(57344), ''), chr(57345), ''), ' ', '')" if marks else "y"
    return f"list_filter(list_transform(regexp_split_to_array({cleaned(html, marks)}, '<[^>]*>'), lambda x: {piece}), lambda y: {visible} <> '')"


def norm(x: str = "text") -> str:
    return f"lower(regexp_replace({x}, '[^\\p{{L}}]', '', 'g'))"


#: The sequence number at which testing begins.
CUT = f"(SELECT CAST(floor(count(*) * {TUNING_SHARE}) AS BIGINT) FROM pages)"


def pages(labels: int = 2, only: str = "true") -> str:
    """Pages with keys under an empty rule list, first copies only, and of these the ones that `only` names."""
    return f"""pg AS (SELECT page_id, page_id AS seq, url, html, {host()} AS host, {base()} AS page_key FROM pages),
pd AS (SELECT *, {domain(labels=labels)} AS domain FROM pg),
uq AS (SELECT * FROM pd WHERE page_id IN (SELECT min(page_id) FROM pd GROUP BY domain, page_key) AND {only})"""


BLOCKS = f"""ba AS (SELECT page_id, {pieces()} AS texts FROM uq),
blk AS (SELECT page_id, unnest(range(len(texts))) AS block_no, unnest(texts) AS text FROM ba),
hb AS (SELECT page_id, block_no, text, md5({norm()}) AS h FROM blk),
hs AS (SELECT DISTINCT page_id, h FROM hb)"""

BRANCH = f"""pp AS (SELECT *, list_filter(string_split({path('page_key')}, '/'), lambda x: x <> '') AS parts FROM uq),
br0 AS (
  SELECT page_id, seq, domain, 0 AS level, 'root' AS prefix FROM pp
  UNION ALL SELECT page_id, seq, domain, 1, 'd:' || domain FROM pp
  UNION ALL SELECT page_id, seq, domain, 2, 'h:' || host FROM pp WHERE host <> domain
  UNION ALL SELECT page_id, seq, domain, 3 + i, 'h:' || host || '/' || array_to_string(list_slice(parts, 1, i + 1), '/') FROM (SELECT *, unnest(range(len(parts) - 1)) AS i FROM pp)
  UNION ALL SELECT page_id, seq, domain, 99, 'k:' || page_key FROM pp),
br AS (SELECT page_id, seq, domain, CAST(level AS INTEGER) AS level, md5(prefix) AS node FROM br0)"""

SUPPORT = "sup AS (SELECT *, row_number() OVER (PARTITION BY node ORDER BY seq) AS n_s FROM br)"
COUNTS = "cnt AS (SELECT br.page_id, br.seq, br.level, br.node, hs.h, row_number() OVER (PARTITION BY br.node, hs.h ORDER BY br.seq) AS c FROM br JOIN hs USING (page_id))"
FINAL = "fs AS (SELECT node, level, count(*) AS n_s FROM br GROUP BY node, level), fc AS (SELECT node, level, h, count(*) AS c FROM br JOIN hs USING (page_id) GROUP BY node, level, h)"


def pick(rule: Rule, supports: str = "sup", name: str = "pick") -> str:
    if rule.base == "root":
        fits = "level = 0"
    elif rule.base == "domain":
        fits = "level = 1"
    else:
        fits = f"level = 0 OR n_s >= {rule.least}"
    limit = str(rule.c_max)
    if rule.relax_at is not None:
        limit = f"CASE WHEN max(n_s) FILTER (WHERE level = 1) > {rule.relax_at} THEN {rule.relaxed_c_max} ELSE {rule.c_max} END"
    return f"""{name} AS (SELECT page_id, max(level) FILTER (WHERE {fits}) AS level, arg_max(node, level) FILTER (WHERE {fits}) AS node,
  arg_max(n_s, level) FILTER (WHERE {fits}) AS n_s, CAST({limit} AS INTEGER) AS c_max FROM {supports} GROUP BY page_id)"""


def decided(rule: Rule, labels: int = 2, only: str = "true") -> str:
    """CTEs up to `dec`, the decisions of a rule as of arrival."""
    return f"""WITH {pages(labels, only)}, {BLOCKS}, {BRANCH}, {SUPPORT}, {COUNTS}, {pick(rule)},
dec AS (SELECT hb.page_id, hb.block_no, hb.text, hb.h, p.level, p.node, p.n_s, c.c, p.c_max, c.c <= p.c_max AS is_content
  FROM hb JOIN pick p USING (page_id) JOIN cnt c ON c.page_id = hb.page_id AND c.h = hb.h AND c.node = p.node)"""


DECISION = "SELECT page_id, CAST(block_no AS INTEGER) AS block_no, h, level, node, n_s, c, c_max, is_content FROM dec"


def decision(rule: Rule, labels: int = 2) -> str:
    return f"{decided(rule, labels)} {DECISION}"


def hindsight(rule: Rule, labels: int = 2) -> str:
    return f"""WITH {pages(labels)}, {BLOCKS}, {BRANCH}, {FINAL}, known AS (SELECT br.page_id, br.level, br.node, fs.n_s FROM br JOIN fs USING (node)), {pick(rule, 'known')},
dec AS (SELECT hb.page_id, hb.block_no, hb.text, hb.h, p.level, p.node, p.n_s, c.c, p.c_max, c.c <= p.c_max AS is_content
  FROM hb JOIN pick p USING (page_id) JOIN fc c ON c.h = hb.h AND c.node = p.node) {DECISION}"""


TEXTS = """SELECT page_id, coalesce(string_agg(text, chr(10) ORDER BY block_no) FILTER (WHERE is_content), '') AS text, count(*) AS n_blocks,
  CAST(count(*) FILTER (WHERE is_content) AS BIGINT) AS n_kept FROM dec GROUP BY page_id"""

_PAIR = "string_split(q, '=')"


def params(source: str, key: str, u: str, extra: str = "") -> str:
    """CTE body: (key, k, v) of the parameters of an address, encoded in one way."""
    return f"""SELECT {key}, url_encode(url_decode(split_part(p, '=', 1))) AS k,
  url_encode(url_decode(CASE WHEN contains(p, '=') THEN substr(p, instr(p, '=') + 1) ELSE '' END)) AS v
  FROM (SELECT {key}, unnest(string_split({query(u)}, '&')) AS p FROM {source}) WHERE p <> ''{extra}"""


def feed_items() -> str:
    return f"""n AS (SELECT count(*) AS n FROM pages), st AS (SELECT (SELECT count(*) FROM events) // (2 * n) AS step, n FROM n),
pu AS (SELECT page_id, url, {title()} AS title, {plain()} AS pl, {base()} AS bs, CAST(nullif(regexp_extract(url, '/(?:en|de|fr|es)/([0-9]+)', 1), '') AS BIGINT) AS doc_id FROM pages),
two AS (SELECT *, unnest([0, 1]) AS copy FROM pu),
it0 AS (SELECT t.*, t.page_id + t.copy * st.n AS item_id, st.step FROM two t, st),
items AS (SELECT i.item_id, i.page_id, {host('i.url')} AS reader, e.event_type AS feed, i.title,
  coalesce(substr(d.text, 1, 200), '') || CASE WHEN copy = 1 THEN '[feed]' ELSE '' END AS description,
  date_trunc('day', e.ts) AS published, e.ts, i.item_id AS seq,
  CASE i.page_id % 4 WHEN 0 THEN CASE WHEN copy = 1 THEN 'http://go.example.org/r/' || i.page_id ELSE i.url END
    WHEN 1 THEN CASE WHEN copy = 1 THEN pl || CASE WHEN contains(pl, '?') THEN '&' ELSE '?' END || 'utm_source=' || e.event_type ELSE i.url END
    WHEN 2 THEN bs || CASE WHEN copy = 1 THEN '?b=~z&a=1' ELSE '?a=1&b=%7Ez' END
    ELSE i.url END AS request_url
  FROM it0 i JOIN events e ON e.event_id = i.item_id * i.step LEFT JOIN documents d USING (doc_id))"""


REDIRECTS = """rd AS (
  SELECT 'http://go.example.org/r/' || page_id AS request_url, CASE WHEN page_id % 8 = 0 THEN 'http://go.example.org/r2/' || page_id ELSE url END AS response_url FROM pages WHERE page_id % 4 = 0
  UNION ALL SELECT 'http://go.example.org/r2/' || page_id, url FROM pages WHERE page_id % 8 = 0
  UNION ALL SELECT * FROM (VALUES ('http://loop.example.org/a', 'http://loop.example.org/a'), ('http://loop.example.org/b', 'http://loop.example.org/c'), ('http://loop.example.org/c', 'http://loop.example.org/b')) v(a, b)),
walk AS (SELECT request_url, request_url AS here, [request_url] AS path FROM rd
  UNION ALL SELECT w.request_url, r.response_url, list_append(w.path, r.response_url) FROM walk w JOIN rd r ON r.request_url = w.here WHERE NOT list_contains(w.path, r.response_url)),
closed AS (SELECT request_url, arg_max(here, len(path)) AS response_url, max(len(path)) - 1 AS hops FROM walk GROUP BY request_url)"""


def chained(rules, u: str = "pl") -> str:
    """The number of the first rule that applies to an address."""
    chain = " ".join(f"WHEN regexp_matches({u}, '{r.pattern}') THEN {r.rule_id}" for r in rules)
    return f"CASE {chain} END"


def retained(rules) -> str:
    """Whether the rule `rule_id` retains the parameter `k`."""
    keeps = " ".join(f"WHEN {r.rule_id} THEN k IN ({', '.join(repr(x) for x in r.retain)})" for r in rules)
    return f"CASE rule_id {keeps} ELSE false END"


#: CTE body: host and parameter pairs that pages are told apart by.
TELLING = """SELECT host, k FROM (SELECT host, bs, k, count(DISTINCT v) AS nv, count(DISTINCT title) AS nt FROM lp JOIN lq USING (page_id) GROUP BY host, bs, k) GROUP BY host, k HAVING max(nv) >= 2 AND max(nt) >= 2"""


def staged(labels: int = 2, rules=(), learned: bool = False) -> str:
    """CTEs up to `keys`, every item's key after each step; step three under a rule list, given or learned from the pages."""
    h = host("step1")
    third, more = base("step1"), ""
    if rules:
        more = f"hit AS (SELECT item_id, {chained(rules, plain('step1'))} AS rule_id FROM rs), kq AS (SELECT item_id, string_agg(k || '=' || v, '&' ORDER BY k, v) AS kq FROM pr JOIN hit USING (item_id) WHERE {retained(rules)} GROUP BY item_id),"
    if learned:
        more = f"""lp AS (SELECT page_id, {host()} AS host, {base()} AS bs, {title()} AS title FROM pages), lq AS ({params('pages', 'page_id', 'url')}), tell AS ({TELLING}),
kq AS (SELECT item_id, string_agg(pr.k || '=' || v, '&' ORDER BY pr.k, v) AS kq FROM pr JOIN rs USING (item_id) JOIN tell t ON t.host = {h} AND t.k = pr.k GROUP BY item_id),"""
    if more:
        third = f"{base('step1')} || coalesce('?' || kq.kq, '')"
    return f"""WITH RECURSIVE {feed_items()}, {REDIRECTS},
rs AS (SELECT i.*, coalesce(c.response_url, i.request_url) AS step1 FROM items i LEFT JOIN closed c USING (request_url)),
pr AS (SELECT item_id, '_cid_' AS k, md5(title) AS v FROM rs UNION ALL {params('rs', 'item_id', 'step1')}),
q AS (SELECT item_id, string_agg(k || '=' || v, '&' ORDER BY k, v) AS q FROM pr GROUP BY item_id), {more}
sk AS (SELECT rs.item_id, reader, feed, ts, {domain(h, labels)} AS domain, request_url AS raw, step1, {base('step1')} || '?' || q.q AS step2, {third} AS step3 FROM rs JOIN q USING (item_id) {'LEFT JOIN kq USING (item_id)' if more else ''}),
keys AS (SELECT item_id, reader, domain, ts, unnest(['raw', 'step1', 'step2', 'step3']) AS stage, unnest([raw, step1, step2, step3]) AS key FROM sk)"""


FUNNEL = "SELECT stage, count(*) AS docs, count(DISTINCT domain || ' ' || key) AS distinct_keys, count(*) - count(DISTINCT domain || ' ' || key) AS duplicates, round((count(*) - count(DISTINCT domain || ' ' || key)) / count(*), 6) AS share FROM keys GROUP BY stage"


def page_key(rules=RULES) -> str:
    """Keys under the rule list, first applicable rule."""
    return f"""WITH pg AS (SELECT page_id, url, {plain()} AS pl, {base()} AS bs, {title()} AS title, {host()} AS host FROM pages),
hit AS (SELECT page_id, {chained(rules)} AS rule_id FROM pg),
pr AS (SELECT page_id, '_cid_' AS k, md5(title) AS v FROM pg UNION ALL {params('pg', 'page_id', 'url')}),
kept AS (SELECT page_id, string_agg(k || '=' || v, '&' ORDER BY k, v) AS q FROM pr JOIN hit USING (page_id) WHERE {retained(rules)} GROUP BY page_id)
SELECT page_id, host, {domain()} AS domain, bs || coalesce('?' || q, '') AS page_key FROM pg LEFT JOIN kept USING (page_id)"""


def gold() -> str:
    windows = " OR ".join(f"share BETWEEN {a} AND {b}" for a, b in GOLD_WINDOWS)
    return f"""gp AS (SELECT page_id, CAST(nullif(regexp_extract(url, '/(?:en|de|fr|es)/([0-9]+)', 1), '') AS BIGINT) AS doc_id, page_id / (SELECT greatest(1, count(*) - 1) FROM pages) AS share FROM pages),
gold AS (SELECT page_id, page_id AS seq, doc_id, d.text AS gold, d.lang, {windows} AS in_gold, count(*) OVER (PARTITION BY doc_id) = 1 AS unique_gold FROM gp JOIN documents d USING (doc_id))"""


def words(x: str) -> str:
    return f"list_filter(regexp_split_to_array(coalesce({x}, ''), '\\s+'), lambda w: w <> '')"


def bags(labels: int = 2) -> str:
    """CTEs `sc`: bag scores of the texts in `ex` for gold pages."""
    return f"""{gold()},
tk AS (SELECT g.page_id, g.seq, {words('g.gold')} AS a, {words('e.text')} AS b FROM gold g JOIN uq USING (page_id) LEFT JOIN ex e USING (page_id) WHERE g.in_gold),
wa AS (SELECT page_id, w, count(*) AS n FROM (SELECT page_id, unnest(a) AS w FROM tk) GROUP BY page_id, w),
wb AS (SELECT page_id, w, count(*) AS n FROM (SELECT page_id, unnest(b) AS w FROM tk) GROUP BY page_id, w),
cm AS (SELECT page_id, CAST(sum(least(wa.n, wb.n)) AS BIGINT) AS common FROM wa JOIN wb USING (page_id, w) GROUP BY page_id),
s0 AS (SELECT page_id, seq, CAST(len(a) AS BIGINT) AS n_gold, CAST(len(b) AS BIGINT) AS n_out, coalesce(common, 0) AS common FROM tk LEFT JOIN cm USING (page_id)),
s1 AS (SELECT *, CASE WHEN n_gold = 0 AND n_out = 0 THEN 1.0::DOUBLE WHEN n_gold = 0 THEN 0.0 ELSE common / n_gold END AS recall,
  CASE WHEN n_gold = 0 AND n_out = 0 THEN 1.0::DOUBLE WHEN n_out = 0 THEN 0.0 ELSE common / n_out END AS precision FROM s0),
sc AS (SELECT *, CASE WHEN precision + recall = 0 THEN 0.0::DOUBLE ELSE 2 * precision * recall / (precision + recall) END AS f1 FROM s1)"""


_PARTS = (("other", "(?is)^(.*?)<nav"), ("nav", "(?is)<nav[^>]*>(.*)</nav>"), ("ad", '(?is)<div class="ad">(.*?)</div>'), ("article", "(?is)<article>(.*)</article>"), ("footer", "(?is)<footer>(.*)</footer>"))
#: CTE: the region of each block of the given pages, which all have the same parts in the same order.
REGIONS = "rg AS (SELECT page_id, unnest(range(len(names))) AS block_no, unnest(names) AS region FROM (SELECT page_id, list_concat({}) AS names FROM uq))".format(
    ", ".join(f"""list_transform({pieces(html=f"regexp_extract(html, '{pattern}', 1)")}, lambda z: '{name}')""" for name, pattern in _PARTS)
)


def method_texts(methods: dict[str, str]) -> str:
    """CTE `ex`: method, page_id, text from queries of (page_id, block_no, text, is_content)."""
    one = "SELECT '{}' AS method, page_id, coalesce(string_agg(text, chr(10) ORDER BY block_no) FILTER (WHERE is_content), '') AS text FROM ({}) GROUP BY page_id"
    return "ex AS (" + " UNION ALL ".join(one.format(k, v) for k, v in methods.items()) + ")"


def method_scores(methods: dict[str, str], labels: int = 2, only: str = "true", more: str = "") -> str:
    """CTEs up to `sc`: bag scores (method, page_id, seq, domain, precision, recall, f1) of every method at the gold pages."""
    return f"""WITH {pages(labels, only)}, {gold()}, {method_texts(methods)},
gm AS (SELECT g.page_id, g.seq, uq.domain, {words('g.gold')} AS a FROM gold g JOIN uq USING (page_id) WHERE g.in_gold{more}),
tk AS (SELECT m.method, gm.*, {words('e.text')} AS b FROM gm CROSS JOIN (VALUES {', '.join(f"('{k}')" for k in methods)}) m(method) LEFT JOIN ex e ON e.method = m.method AND e.page_id = gm.page_id),
wa AS (SELECT page_id, w, count(*) AS n FROM (SELECT page_id, unnest(a) AS w FROM gm) GROUP BY page_id, w),
wb AS (SELECT method, page_id, w, count(*) AS n FROM (SELECT method, page_id, unnest(b) AS w FROM tk) GROUP BY method, page_id, w),
cm AS (SELECT method, wb.page_id, CAST(sum(least(wa.n, wb.n)) AS BIGINT) AS common FROM wb JOIN wa ON wa.page_id = wb.page_id AND wa.w = wb.w GROUP BY method, wb.page_id),
s0 AS (SELECT tk.method, tk.page_id, seq, domain, len(a) AS n_gold, len(b) AS n_out, coalesce(common, 0) AS common FROM tk LEFT JOIN cm ON cm.method = tk.method AND cm.page_id = tk.page_id),
s1 AS (SELECT *, CASE WHEN n_gold = 0 AND n_out = 0 THEN 1.0::DOUBLE WHEN n_gold = 0 THEN 0.0 ELSE common / n_gold END AS recall,
  CASE WHEN n_gold = 0 AND n_out = 0 THEN 1.0::DOUBLE WHEN n_out = 0 THEN 0.0 ELSE common / n_out END AS precision FROM s0),
sc AS (SELECT *, CASE WHEN precision + recall = 0 THEN 0.0::DOUBLE ELSE 2 * precision * recall / (precision + recall) END AS f1 FROM s1)"""


def blocks_of_rule(rule: Rule, labels: int = 2, only: str = "true") -> str:
    return f"{decided(rule, labels, only)} SELECT page_id, block_no, text, is_content FROM dec"


CURVE = "cu AS (SELECT method, domain, seq, page_id, count(*) OVER w AS j, avg(f1) OVER w AS mean FROM sc WINDOW w AS (PARTITION BY {} ORDER BY seq))"
