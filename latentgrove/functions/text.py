"""Text expressions of the cleaning stage, all inside Catalyst."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Accented letters, in natural order, and what they fold to.
ACCENTED = "àáâãäåçèéêëìíîïñòóôõöøùúûüýÿāăąćčďđēėęěğīįłńňōőŕřśşšťţūůűųźżž"
PLAIN = "aaaaaaceeeeiiiinoooooouuuuyyaaaccddeeeegiilnnoorrssSttuuuuzzz".replace("S", "s")
# Letters that fold to two.
WIDE = {"ß": "ss", "æ": "ae", "œ": "oe"}

# Short stop-word lists.
STOP_WORDS = {
    "en": "a an and are as at be by for from has he in is it its of on or that the this to was were will with".split(),
    "fr": "au aux avec ce ces dans de des du elle en et il la le les leur mais ne ou par pas pour que qui sur un une".split(),
    "de": "als am an auf aus bei das dem den der des die ein eine er es fur ist im in mit nicht sich sie und von zu".split(),
    "es": "al con de del el en es la las lo los no para pero por que se sin su sus un una y".split(),
}


def strip_html(html: Column) -> Column:
    """Text of a page: without comments, scripts and styles, then without tags; a few entities; single spaces."""
    s = F.regexp_replace(html, r"(?is)<!--.*?(?:-->|\z)|<script\b.*?(?:</script\s*>|\z)|<style\b.*?(?:</style\s*>|\z)", " ")
    s = F.regexp_replace(s, r"<[a-zA-Z/!?][^>]*>", " ")
    for name, char in (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        s = F.replace(s, F.lit(name), F.lit(char))
    return F.trim(F.regexp_replace(s, r"[ \t\r\n]+", " "))


def page_title(html: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_extract(html, r"(?is)<title[^>]*>(.*?)</title", 1), r"[ \t\r\n]+", " "))


def canonical_url(url: Column) -> Column:
    """Without fragment and trailing slash, host in lower case, no tracking parameter ``ref``."""
    u = F.regexp_replace(F.trim(url), r"#.*$", "")
    u = F.regexp_replace(u, r"([?&])ref=[^&]*", "$1")
    u = F.regexp_replace(u, r"[?&]+$", "")
    u = F.regexp_replace(u, r"/+$", "")
    host = F.regexp_extract(u, r"^([a-zA-Z]+://[^/?]*)", 1)
    return F.concat(F.lower(host), F.substring(u, F.length(host) + 1, F.length(u)))


def fold_accents(text: Column) -> Column:
    """Lower case without accents, by one table."""
    s = F.translate(F.lower(text), ACCENTED, PLAIN)
    for a, b in WIDE.items():
        s = F.replace(s, F.lit(a), F.lit(b))
    return s


def tokens(text: Column, pattern: str = "[a-z0-9]+", min_len: int = 1) -> Column:
    """Tokens of a folded text; a null text has none."""
    t = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(pattern), F.lit(0))
    return t if min_len <= 1 else F.filter(t, lambda x: F.length(x) >= min_len)


def drop_stopwords(toks: Column, words: list[str]) -> Column:
    return F.filter(toks, lambda x: ~x.isin(words)) if words else toks


def ngrams(toks: Column, n: int) -> Column:
    """n consecutive tokens, joined by a space."""
    last = F.size(toks) - F.lit(n)
    grams = F.transform(F.sequence(F.lit(0), last), lambda i: F.concat_ws(" ", *[F.get(toks, i + j) for j in range(n)]))
    return F.when(last >= 0, grams).otherwise(F.array().cast("array<string>"))
