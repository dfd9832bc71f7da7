"""Column expressions for page features: tokens, shingles, signatures, URLs, HTML."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

#: Everything but letters and digits separates words.
SEPARATOR = r"[^\p{L}\p{N}]+"
PAD = "_"


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def tokens(text: Column | str, pattern: str = SEPARATOR) -> Column:
    """Words of a text in order, lower-cased; null text gives an empty array."""
    return F.coalesce(F.filter(F.split(F.lower(_c(text)), pattern), lambda w: w != ""), F.array().cast("array<string>"))


def length_of(toks: Column | str) -> Column:
    """Page length: total word occurrences."""
    return F.size(_c(toks))


def shingles(toks: Column | str, k: int = 3, hashed: bool = True) -> Column:
    """Set of k-grams of a word array with k - 1 pads at its end, as hashes or as strings."""
    t = _c(toks)

    def gram(i: Column) -> Column:
        # Only plain lookups inside: whatever stands in a lambda runs for every element.
        joined = F.concat_ws(" ", *(F.coalesce(F.get(t, i + j), F.lit(PAD)) for j in range(k)))
        return F.xxhash64(joined) if hashed else joined

    empty = F.array().cast("array<bigint>" if hashed else "array<string>")
    return F.when(F.size(t) > 0, F.array_distinct(F.transform(F.sequence(F.lit(0), F.size(t) - 1), gram))).otherwise(empty)


def exact_signature(text: Column | str, normalize: bool = True) -> Column:
    """One digest for each page; normalised: over its words, so that layout and case don't count."""
    t = _c(text)
    return F.md5(F.array_join(tokens(t), " ")) if normalize else F.md5(F.coalesce(t, F.lit("")))


def html_text(html: Column | str) -> Column:
    """Visible text of a page: scripts, styles, comments and tags out, common entities undone."""
    h = F.coalesce(_c(html), F.lit(""))
    h = F.regexp_replace(h, r"(?s)<!--.*?-->", " ")
    h = F.regexp_replace(h, r"(?is)<(script|style|nav)\b.*?</(script|style|nav)>", " ")
    h = F.regexp_replace(h, r"(?s)<[^>]*>", " ")
    for entity, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        h = F.replace(h, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(h, r"\s+", " "))


def url_host(url: Column | str) -> Column:
    return F.lower(F.regexp_extract(_c(url), r"^[a-zA-Z][a-zA-Z0-9+.-]*://([^/?#]*)", 1))


def url_features(url: Column | str) -> Column:
    """Struct url_len, host, tld, is_dynamic of a URL."""
    u = _c(url)
    host = url_host(u)
    return F.struct(
        F.length(u).alias("url_len"), host.alias("host"), F.substring_index(host, ".", -1).alias("tld"), F.coalesce(u.contains("?"), F.lit(False)).alias("is_dynamic")
    )


def canonical_url(url: Column | str) -> Column:
    """URL without scheme, mobile or www prefix, tracking suffix, fragment, .html and trailing slash."""
    u = F.lower(F.regexp_replace(_c(url), r"^[a-zA-Z]+://", ""))
    u = F.regexp_replace(u, r"^(www|m)\.", "")
    u = F.regexp_replace(u, r"[?#].*$", "")
    return F.regexp_replace(F.regexp_replace(u, r"\.html$", ""), r"/+$", "")
