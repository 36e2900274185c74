"""Column functions on HTML and on block texts."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Tags that do not cut text into blocks.
INLINE = ("em", "strong", "i", "font", "a", "b", "u", "span", "small", "big", "sub", "sup", "tt", "abbr", "mark", "code", "cite", "q", "s")
#: Entities decoded by replacement; the ampersand comes last.
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&apos;", "'"), ("&nbsp;", " "), ("&copy;", "©"), ("&middot;", "·"), ("&mdash;", "—"), ("&ndash;", "–"), ("&hellip;", "…"), ("&amp;", "&"))
#: Marks round the text of links while inline tags are dropped.
LINK_OPEN, LINK_CLOSE = "", ""

NOISE = ("(?is)<script[^>]*>.*?</script>", "(?is)<style[^>]*>.*?</style>", "(?s)<!--.*?-->", "(?i)<!doctype[^>]*>")
TITLE = "(?is)<title[^>]*>(.*?)</title>"


def inline_pattern(tags: tuple[str, ...] = INLINE) -> str:
    return f"(?i)</?({'|'.join(tags)})(\\s[^>]*)?/?>"


def title_of(html: Column) -> Column:
    """The title in the page header, blanks trimmed."""
    return F.trim(decoded(F.regexp_extract(html, TITLE, 1)))


def decoded(text: Column) -> Column:
    for entity, char in ENTITIES:
        text = F.replace(text, F.lit(entity), F.lit(char))
    return text


def without_noise(html: Column) -> Column:
    """Scripts, styles, comments and the document type each become a block border."""
    for pattern in NOISE:
        html = F.regexp_replace(html, pattern, "<x>")
    return html


def without_inline(html: Column, tags: tuple[str, ...] = INLINE) -> Column:
    return F.regexp_replace(html, inline_pattern(tags), "")


def with_link_marks(html: Column) -> Column:
    return F.regexp_replace(F.regexp_replace(html, "(?i)<a(\\s[^>]*)?>", LINK_OPEN), "(?i)</a>", LINK_CLOSE)


def block_texts(html: Column, tags: tuple[str, ...] = INLINE, marks: bool = False, keep_head: bool = True) -> Column:
    """Texts of the blocks of a page in order, as an array; inside whole-stage code, without a row per tag."""
    body = without_noise(html)
    if not keep_head:
        body = F.regexp_replace(body, "(?is)<head[^>]*>.*?</head>", "<x>")
    pieces = F.split(without_inline(with_link_marks(body) if marks else body, tags), "<[^>]*>")
    clean = F.transform(pieces, lambda x: F.trim(F.regexp_replace(F.when(F.contains(x, F.lit("&")), decoded(x)).otherwise(x), "\\s+", " ")))
    return F.filter(clean, lambda x: (F.regexp_replace(x, f"[{LINK_OPEN}{LINK_CLOSE} ]", "") if marks else x) != "")


def norm(text: Column) -> Column:
    """Letters only, in lower case."""
    return F.lower(F.regexp_replace(text, "[^\\p{L}]", ""))


def block_hash(text: Column) -> Column:
    return F.md5(norm(text))


def words(text: Column) -> Column:
    """White-space tokens."""
    return F.filter(F.split(text, "\\s+"), lambda x: x != "")
