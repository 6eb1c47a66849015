"""Main text of web pages as a column expression: no shuffle, no Python."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Patterns that Java's and RE2's regular expressions read alike, and character entities (the ampersand last).
ARTICLE = r"(?s)<article[^>]*>(.*)</article>"
DROPPED = r"(?s)<!--.*?-->|<script[^>]*>.*?</script>|<style[^>]*>.*?</style>|<nav[^>]*>.*?</nav>|<footer[^>]*>.*?</footer>"
BLOCK = r"</?(?:p|br|h[1-6]|li|ul|ol|div|tr|table)(?: [^>]*)?/?>"
TAG = r"<[^>]*>"
BLANKS = r"[ \t\r\f]*\n[ \t\r\f\n]*"
ENTITIES = {"&lt;": "<", "&gt;": ">", "&quot;": '"', "&nbsp;": " ", "&copy;": "©", "&middot;": "·", "&amp;": "&"}


def main_text(html: Column) -> Column:
    """The text of a page's article, a line a block, without markup; a page without one, or null, has the empty text."""
    text = F.regexp_replace(F.regexp_extract(F.coalesce(html, F.lit("")), ARTICLE, 1), DROPPED, "")
    text = F.regexp_replace(F.regexp_replace(text, BLOCK, "\n"), TAG, "")
    for entity, sign in ENTITIES.items():
        text = F.replace(text, F.lit(entity), F.lit(sign))
    return F.regexp_replace(F.regexp_replace(text, BLANKS, "\n"), r"^\n|\n$", "")


def sql(html: str) -> str:
    """The same in DuckDB's SQL."""
    text = f"regexp_replace(regexp_extract(coalesce({html}, ''), '{ARTICLE}', 1), '{DROPPED}', '', 'g')"
    text = f"regexp_replace(regexp_replace({text}, '{BLOCK}', chr(10), 'g'), '{TAG}', '', 'g')"
    for entity, sign in ENTITIES.items():
        text = f"replace({text}, '{entity}', '{sign}')"
    return f"regexp_replace(regexp_replace({text}, '{BLANKS}', chr(10), 'g'), '^\\n|\\n$', '', 'g')"
