"""Column functions on addresses: parts, domain, canonical query, page key.

The expressions use a regular-expression subset that other SQL engines share, so keys can be checked there.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column
from pyspark.sql import functions as F

_AUTHORITY = "^[A-Za-z][A-Za-z0-9+.-]*://([^/?#:]*)"
#: Name of the parameter that carries the title's hash.
TITLE_PARAM = "_cid_"


@dataclass(frozen=True)
class Rule:
    """A pattern that makes the rule applicable, and the parameters it retains."""

    rule_id: int
    pattern: str
    retain: tuple[str, ...]


@dataclass(frozen=True)
class Scheme:
    """How addresses become page keys."""

    domain_labels: int = 2
    suffixes: tuple[str, ...] = ()
    rules: tuple[Rule, ...] = field(default_factory=tuple)
    multi: str = "first"  # several applicable rules: first, union or successive
    keep_scheme: bool = True
    title_source: str = "html"


def without_fragment(url: Column) -> Column:
    return F.regexp_replace(url, "#.*$", "")


def base_of(url: Column) -> Column:
    """The address without query and fragment."""
    return F.regexp_replace(url, "[?#].*$", "")


def query_of(url: Column) -> Column:
    """The query, empty if there is none."""
    return F.regexp_extract(without_fragment(url), "\\?(.*)$", 1)


def host_of(url: Column) -> Column:
    """The host in lower case; null where the address has none."""
    host = F.lower(F.regexp_extract(url, _AUTHORITY, 1))
    return F.when(host != "", host)


def path_of(url: Column) -> Column:
    return F.regexp_extract(base_of(url), "^[A-Za-z][A-Za-z0-9+.-]*://[^/]*(/.*)$", 1)


def domain_of(host: Column, labels: int = 2, suffixes: tuple[str, ...] = ()) -> Column:
    """The last `labels` labels of a host, one more under a two-part suffix of the list."""
    parts = F.split(host, "\\.")

    def last(n: int) -> Column:
        return F.array_join(F.slice(parts, F.greatest(F.size(parts) - (n - 1), F.lit(1)), F.lit(n)), ".")

    return F.when(last(2).isin(*suffixes), last(labels + 1)).otherwise(last(labels)) if suffixes else last(labels)


def params_of(query: Column) -> Column:
    """Parameters as an array of (k, v), decoded and encoded again in one way, sorted by name, then value."""

    def same(x: Column) -> Column:
        decoded = F.coalesce(F.try_url_decode(x), x)
        return F.replace(F.replace(F.replace(F.url_encode(decoded), F.lit("+"), F.lit("%20")), F.lit("%7E"), F.lit("~")), F.lit("*"), F.lit("%2A"))

    def pair(p: Column) -> Column:
        cut = F.instr(p, "=")
        k = F.when(cut > 0, F.substring(p, F.lit(1), cut - 1)).otherwise(p)
        v = F.when(cut > 0, F.substring(p, cut + 1, F.length(p))).otherwise(F.lit(""))
        return F.struct(same(k).alias("k"), same(v).alias("v"))

    return F.array_sort(F.transform(F.filter(F.split(query, "&"), lambda p: p != ""), pair))


def joined(params: Column) -> Column:
    """A query from its parameters, with its question mark; empty without parameters."""
    text = F.array_join(F.transform(params, lambda p: F.concat(p["k"], F.lit("="), p["v"])), "&")
    return F.when(text != "", F.concat(F.lit("?"), text)).otherwise(F.lit(""))


def titled_params(url: Column, title: Column) -> Column:
    """Sorted parameters with the title's hash among them."""
    own = F.array(F.struct(F.lit(TITLE_PARAM).alias("k"), F.md5(F.coalesce(title, F.lit(""))).alias("v")))
    return F.array_sort(F.concat(params_of(query_of(url)), own))


def canonical(url: Column, title: Column) -> Column:
    """Step two: title parameter added, encoding normalised, names sorted, fragment gone."""
    return F.concat(base_of(url), joined(titled_params(url, title)))


def retained(url: Column, params: Column, rules: tuple[Rule, ...], multi: str = "first") -> Column:
    """Step three on parameters: those that the applicable rules retain, none if no rule applies.

    Rules are literals of the plan, so they fold into one CASE chain and run inside generated code.
    """

    def only(p: Column, rule: Rule) -> Column:
        return F.filter(p, lambda x: x["k"].isin(*rule.retain))

    none = F.filter(params, lambda x: F.lit(False))
    applies = [(url.rlike(r.pattern), r) for r in rules]
    if not rules:
        return none
    if multi == "first":
        chain = F.when(applies[0][0], only(params, applies[0][1]))
        for hit, rule in applies[1:]:
            chain = chain.when(hit, only(params, rule))
        return chain.otherwise(none)
    if multi == "union":
        return F.filter(params, lambda x: _any([hit & x["k"].isin(*r.retain) for hit, r in applies]))
    if multi == "successive":
        out = params
        for hit, rule in applies:
            out = F.when(hit, only(out, rule)).otherwise(out)
        return F.when(_any([hit for hit, _ in applies]), out).otherwise(none)
    raise ValueError(f"multi is first, union or successive, not {multi}")


def _any(conditions: list[Column]) -> Column:
    out = F.lit(False)
    for c in conditions:
        out = out | c
    return out


def page_key(url: Column, title: Column, scheme: Scheme = Scheme()) -> Column:
    """The near-unique identifier of a page from its response address and title."""
    plain = without_fragment(url)
    key = F.concat(base_of(url), joined(retained(plain, titled_params(url, title), scheme.rules, scheme.multi)))
    return key if scheme.keep_scheme else F.regexp_replace(key, "^[A-Za-z][A-Za-z0-9+.-]*://", "")
