"""Text expressions shared by the operators: spaces, entities, tokens, stems, addresses."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

# Spaces that become an ordinary one, and marks that vanish.
SPACES = "              　"
NOTHING = "​﻿­"
ENTITIES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&apos;", "'"), ("&copy;", "©"), ("&middot;", "·"), ("&nbsp;", " "), ("&amp;", "&"))
# Light suffix lists by language, longest first.
SUFFIXES = {
    "en": ("ingly", "edly", "ation", "ings", "ness", "ment", "ing", "ies", "ed", "es", "ly", "s"),
    "de": ("ungen", "heit", "keit", "lich", "isch", "ung", "ern", "en", "er", "es", "em", "e", "n", "s"),
    "fr": ("ements", "ement", "ations", "ation", "euses", "euse", "ment", "eux", "aux", "es", "er", "e", "s", "x"),
    "es": ("amiento", "aciones", "mente", "ación", "adora", "ador", "ando", "iendo", "ado", "ido", "ar", "er", "ir", "os", "as", "es", "o", "a", "s"),
}


def normalize_spaces(text: Column, extra: str = "") -> Column:
    """Special spaces become plain ones, invisible marks go, runs shrink to one space, and the ends are cut."""
    spaces = SPACES + extra
    swapped = F.translate(text, spaces + NOTHING, " " * len(spaces))
    return F.trim(F.regexp_replace(swapped, r"[ \t\r\n\f]+", " "))


def unescape_entities(text: Column) -> Column:
    for name, char in ENTITIES:
        text = F.replace(text, F.lit(name), F.lit(char))
    return text


def tokenize(text: Column) -> Column:
    """Runs of letters and digits, lower-cased."""
    return F.regexp_extract_all(F.lower(text), F.lit(r"([\p{L}\p{N}]+)"), F.lit(1))


def word_count(text: Column) -> Column:
    return F.size(F.filter(F.split(text, " "), lambda w: w != ""))


def stem(word: Column, lang: Column) -> Column:
    """Cut the longest listed suffix that leaves three letters; words of other languages stay."""
    out = word
    for code, suffixes in SUFFIXES.items():
        cut = F.regexp_replace(word, rf"^(.{{3,}}?)(?:{'|'.join(suffixes)})$", "$1")
        out = F.when(lang == code, cut).otherwise(out)
    return out


def host_of(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://([^/?#]+)", 1)


def path_of(url: Column) -> Column:
    return F.regexp_extract(url, r"^[a-z]+://[^/?#]+([^?#]*)", 1)


def url_depth(url: Column) -> Column:
    return F.size(F.filter(F.split(path_of(url), "/"), lambda s: s != ""))


def detect_charset(headers: Column, default: str = "UTF-8") -> Column:
    """Charset from the content-encoding header if it names one, else from the content type, else the default."""
    named = F.upper(F.trim(F.element_at(headers, "content-encoding")))
    typed = F.upper(F.regexp_extract(F.element_at(headers, "content-type"), r"(?i)charset=[\"']?([A-Za-z0-9_-]+)", 1))
    known = F.when(named.isin("UTF-8", "UTF-16", "ISO-8859-1", "US-ASCII", "UTF-16BE", "UTF-16LE"), named)
    return F.coalesce(known, F.when(typed != "", typed), F.lit(default))


def known_charset(charset: Column) -> Column:
    return charset.isin("UTF-8", "ISO-8859-1", "US-ASCII", "UTF-16", "UTF-16BE", "UTF-16LE")


def to_utf8(content: Column, charset: Column) -> Column:
    """Decode with the charsets the JVM function takes; others are read as UTF-8, which ``known_charset`` tells."""
    out = F.decode(content, "UTF-8")
    for name in ("ISO-8859-1", "US-ASCII", "UTF-16", "UTF-16BE", "UTF-16LE"):
        out = F.when(charset == name, F.decode(content, name)).otherwise(out)
    return out
