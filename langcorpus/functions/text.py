"""Text expressions, all JVM-side columns: tokens, markup stripping, excerpts, windows, URL parts.

Each has a DuckDB twin in :mod:`langcorpus.plans.oracle`; patterns avoid look-around so that both engines agree.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

TARGETS = ("de", "es", "fr")
LANGUAGES = ("de", "en", "es", "fr")
DOMINANT = "en"

#: The entities that the pages use.
ENTITIES = (("&nbsp;", " "), ("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&copy;", "©"), ("&middot;", "·"), ("&amp;", "&"))
#: Elements that end a line.
BLOCK_TAGS = "p|br|div|li|ul|ol|h[1-6]|tr|table|article|section|nav|header|footer|title"
#: Endings of files without text.
MEDIA = "\\.(jpg|jpeg|png|gif|svg|webp|ico|css|js|mp3|mp4|avi|zip|gz|exe|pdf)$"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once, however often the body names it."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def tokens(text: Column) -> Column:
    """Lower-case runs of letters."""
    return F.filter(F.split(F.regexp_replace(F.lower(text), "[^\\p{L}]+", " "), " "), lambda x: x != "")


def letters_only(text: Column, fold_case: bool = False) -> Column:
    kept = F.regexp_replace(text, "[^\\p{L}]", "")
    return F.lower(kept) if fold_case else kept


def letters_key(text: Column, fold_case: bool = False) -> Column:
    """Digest of the letters; texts without a letter keep their full text as key."""
    letters = letters_only(text, fold_case)
    return F.md5(F.when(letters == "", F.concat(F.lit("#"), text)).otherwise(letters))


def is_training(text: Column) -> Column:
    """Half of all texts, chosen by their letters so that stamped copies stay on one side."""
    return F.substring(F.md5(letters_only(text)), 1, 1) < "8"


def strip_markup(html: Column, scope: str = "page") -> Column:
    """Text of a page: no scripts, styles, comments or tags; block elements end lines; blanks squeezed."""
    t = html if scope == "page" else F.regexp_extract(html, "(?is)<article[^>]*>(.*?)</article>", 1)
    t = F.regexp_replace(t, "(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    t = F.regexp_replace(t, "(?s)<!--.*?-->", " ")
    t = F.regexp_replace(t, f"(?i)</?({BLOCK_TAGS})[^a-zA-Z>]*[^>]*>", "\n")
    t = F.regexp_replace(t, "<[^>]*>", " ")
    for name, char in ENTITIES:
        t = F.replace(t, F.lit(name), F.lit(char))
    t = F.regexp_replace(t, "[ \\t\\r]+", " ")
    t = F.regexp_replace(t, " ?\\n[ \\n]*", "\n")
    return F.trim(F.regexp_replace(t, "^\\n|\\n$", ""))


def excerpts(text: Column, k: int = 3, m: int = 100, placement: str = "even", key: Column | None = None) -> Column:
    """Array of (pos, start, excerpt): ``k`` slices of ``m`` characters; ``even``, ``head`` or ``hash`` placement."""
    room = F.greatest(F.length(text) - m, F.lit(0))

    def start(i: Column) -> Column:
        if placement == "head":
            at = F.least(i * m, room)
        elif placement == "hash":
            token = F.md5(F.concat_ws("|", key.cast("string"), i.cast("string")))
            at = F.pmod(F.conv(F.substring(token, 1, 8), 16, 10).cast("bigint"), room + 1)
        else:
            at = F.call_function("div", i * room, F.lit(k - 1)) if k > 1 else F.lit(0)
        return (at + 1).cast("int")

    made = F.transform(
        F.sequence(F.lit(0), F.lit(k - 1)),
        lambda i: F.struct(i.alias("pos"), start(i).alias("start"), F.substr(text, start(i), F.lit(m)).alias("excerpt")),
    )
    return made


def char_windows(text: Column, size: int = 100, step: int = 50, tail: str = "drop") -> Column:
    """Array of (i, start, window); a text shorter than a window is one window."""
    n = F.length(text)
    count = F.when(n <= size, F.lit(0)).otherwise(F.floor((n - size) / step).cast("int"))
    if tail == "align":  # one more, aligned to the end, where characters are left over
        count = F.when((n > size) & ((n - size) % step != 0), count + 1).otherwise(count)
    start = lambda i: F.least(i * step + 1, F.greatest(n - size + 1, F.lit(1))) if tail == "align" else i * step + 1
    return F.transform(
        F.sequence(F.lit(0), count),
        lambda i: F.struct(i.alias("i"), start(i).cast("int").alias("start"), F.substr(text, start(i).cast("int"), F.lit(size)).alias("window")),
    )


def host(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, "^[a-zA-Z]+://([^/?#]*)", 1))


def tld(url: Column) -> Column:
    return F.regexp_extract(host(url), "([a-z]+)$", 1)


def path_language(url: Column) -> Column:
    return F.regexp_extract(url, "://[^/]*/([a-z]{2})/", 1)


def page_number(url: Column) -> Column:
    """The document number at the end of a page's path."""
    return F.regexp_extract(url, "://[^/]*/[a-z]{2}/([0-9]+)", 1).try_cast("bigint")


def canonical_url(url: Column, keep_query: bool = True) -> Column:
    """Lower-case scheme and host, no fragment, no trailing slash, optionally no query."""
    bare = F.regexp_replace(url, "#.*$", "")
    if not keep_query:
        bare = F.regexp_replace(bare, "\\?.*$", "")
    head = F.lower(F.regexp_extract(bare, "^([a-zA-Z]+://[^/?]*)", 1))
    rest = F.substr(bare, F.length(head) + 1)
    return F.regexp_replace(F.concat(head, rest), "/+$", "")
