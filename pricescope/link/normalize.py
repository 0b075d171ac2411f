"""Bringing text to one form: case, acronyms, tokens, names, features, codes, synonyms."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Units of one kind, to their canonical spelling and factor.
UNITS = {"gb": ("GB", 1), "gbyte": ("GB", 1), "gigabyte": ("GB", 1), "tb": ("GB", 1024), "mb": ("MB", 1), "mhz": ("MHz", 1), "ghz": ("MHz", 1000)}
_DISK = r"hard disk size|\bhd\b|[0-9]+ ?gb"


def canonical_text(text: Column, acronyms: dict[str, str] | None = None) -> Column:
    """Lower case, blanks collapsed, acronyms written out, word by word."""
    low = F.trim(F.regexp_replace(F.lower(text), r"\s+", " "))
    if not acronyms:
        return low
    table = F.create_map(*[F.lit(x) for kv in acronyms.items() for x in kv])
    return F.array_join(F.transform(F.split(low, " "), lambda t: F.coalesce(table[t], t)), " ")


def tokenize(text: Column) -> Column:
    """Distinct words, sorted."""
    return F.array_sort(F.array_distinct(F.filter(F.split(F.lower(text), "[^a-z0-9]+"), lambda t: t != "")))


def name_words(title: Column, brand: Column) -> Column:
    """A title's words without brand, size and words for disks."""
    bare = F.regexp_replace(F.replace(F.lower(title), F.lower(brand), F.lit(" ")), _DISK, " ")
    return F.trim(F.regexp_replace(bare, "[^a-z]+", " "))


def normalize(feed: DataFrame, synonyms: DataFrame | None = None) -> DataFrame:
    """Adds words and nm (letters only). Synonyms (variant, canonical) are a learned list, broadcast as one map of at most 10000 entries."""
    out = feed.withColumn("words", name_words(F.col("title"), F.coalesce("brand", F.lit("#"))))
    if synonyms is not None:
        pairs = F.map_from_entries(F.array_agg(F.struct("variant", "canonical"))).alias("m")
        listed = synonyms.orderBy(F.desc("support"), "variant").limit(10_000).agg(pairs)
        swap = F.transform(F.split("words", " "), lambda t: F.coalesce(F.try_element_at(F.col("m"), t), t))
        out = out.crossJoin(F.broadcast(listed)).withColumn("words", F.array_join(swap, " ")).drop("m")
    return out.withColumn("nm", F.regexp_replace("words", " ", ""))


def harmonize_feature(text: Column, units: dict = UNITS) -> Column:
    """'HD 160GB', 'hard disk size 160gb' -> (name, value, unit); null where there is no number with a known unit."""
    low = F.lower(text)
    number = F.regexp_extract(low, r"([0-9]+(?:\.[0-9]+)?) ?([a-z]+)", 1)
    unit = F.regexp_extract(low, r"([0-9]+(?:\.[0-9]+)?) ?([a-z]+)", 2)
    names = F.create_map(*[F.lit(x) for u, (c, _) in units.items() for x in (u, c)])
    factors = F.create_map(*[F.lit(x) for u, (_, f) in units.items() for x in (u, f)])
    name = F.when(low.rlike("disk|hd|drive"), "size").otherwise(F.trim(F.regexp_extract(low, r"^([a-z ]+?) ?[0-9]", 1)))
    value = number.try_cast("decimal(18,4)") * factors[unit]
    return F.when(names[unit].isNotNull(), F.struct(name.alias("name"), value.cast("decimal(18,4)").alias("value"), names[unit].alias("unit")))


def match_features(features: DataFrame, reference: DataFrame) -> DataFrame:
    """Features (name, value, unit) with their number in a standard database, null where there is none."""
    return features.join(reference.select("feature_id", "name", "value", "unit"), ["name", "value", "unit"], "left")


def code_valid(code: Column) -> Column:
    """Thirteen digits, the last one right: weights 1 and 3 in turn give a multiple of ten."""
    digits = [F.substring(code, i, 1).try_cast("int") * (3 if i % 2 == 0 else 1) for i in range(1, 14)]
    total = digits[0]
    for d in digits[1:]:
        total = total + d
    return F.coalesce(code.rlike("^[0-9]{13}$") & (total % 10 == 0), F.lit(False))
