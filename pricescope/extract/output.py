"""Output rules and token grammars, all in built-in functions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Spellings of currencies.
CURRENCIES = {"$": "USD", "€": "EUR", "£": "GBP", "eur": "EUR", "usd": "USD", "gbp": "GBP", "chf": "CHF"}
#: Named token grammars.
GRAMMARS = {"number": r"[0-9]+(?:[.,][0-9]+)*", "word": r"[A-Za-z]+", "price": r"(?:[$€£] ?)?[0-9]+(?:[.,][0-9]+)*(?: ?(?:EUR|USD|GBP|CHF))?", "date": r"[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}[./][0-9]{1,2}[./][0-9]{4}"}


def tokens(text: Column, grammar: str) -> Column:
    return F.regexp_extract_all(text, F.lit(GRAMMARS.get(grammar, grammar)), F.lit(0))


def annotate_price(text: Column) -> Column:
    """'1.234,56 EUR', '$1,234.56' -> (amount, currency); the last separator before one or two digits is the decimal one."""
    number = F.regexp_extract(text, r"([0-9]+(?:[.,][0-9]{3})*(?:[.,][0-9]{1,2})?)", 1)
    cents = F.regexp_extract(number, r"[.,]([0-9]{1,2})$", 1)
    whole = F.regexp_replace(F.regexp_replace(number, r"[.,][0-9]{1,2}$", ""), "[.,]", "")
    amount = F.concat(whole, F.lit("."), F.when(cents == "", "00").otherwise(cents)).try_cast("decimal(18,2)")
    sign = F.lower(F.regexp_extract(text, r"([$€£]|(?i:eur|usd|gbp|chf))", 1))
    table = F.create_map(*[F.lit(x) for kv in CURRENCIES.items() for x in kv])
    return F.when((whole != "") & amount.isNotNull(), F.struct(amount.alias("amount"), table[sign].alias("currency")))


def clean_ws(text: Column) -> Column:
    return F.trim(F.regexp_replace(text, r"\s+", " "))


def checksum(text: Column) -> Column:
    return F.md5(text)


def html_fragment(html: Column, tag: str) -> Column:
    """The first such element with its markup."""
    return F.regexp_extract(html, rf"(?s)(<{tag}\b.*?</{tag}>)", 1)


def std_date(text: Column) -> Column:
    """Several spellings to one date; null where none fits."""
    formats = ("yyyy-MM-dd", "dd.MM.yyyy", "MM/dd/yyyy", "d.M.yyyy")
    return F.coalesce(*[F.try_to_timestamp(text, F.lit(f)) for f in formats]).cast("date")


def replace_chars(text: Column, old: str, new: str) -> Column:
    return F.translate(text, old, new)
