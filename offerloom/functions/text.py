"""Column functions on offer texts and codes; all of them are built-in expressions."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

TOKEN = r"[A-Za-z0-9\x{00C0}-\x{024F}]+(?:[-/.][A-Za-z0-9\x{00C0}-\x{024F}]+)*"
SPLIT_TOKEN = r"[A-Za-z0-9\x{00C0}-\x{024F}]+"


@dataclass(frozen=True)
class FeatureRule:
    """A family of product features; group 1 of ``regex`` is the value where there is one."""

    kind: str
    regex: str


NUMBER = r"[0-9]+(?:[.,][0-9]+)?"
DEFAULT_RULES = (
    FeatureRule("dimension", rf"\b{NUMBER} ?(?:x ?{NUMBER} ?)*(?:mm|cm|inch)\b"),
    FeatureRule("weight", rf"\b{NUMBER} ?(?:kg|g|lbs|oz)\b"),
    FeatureRule("capacity", rf"\b{NUMBER} ?(?:mAh|Ah|Wh)\b"),
    FeatureRule("voltage", rf"\b{NUMBER} ?V\b"),
    FeatureRule("power", rf"\b{NUMBER} ?(?:W|kW)\b"),
    FeatureRule("storage", rf"\b{NUMBER} ?(?:KB|MB|GB|TB)\b"),
    FeatureRule("frequency", rf"\b{NUMBER} ?(?:Hz|kHz|MHz|GHz)\b"),
    FeatureRule("resolution", r"\b[0-9]{3,4} ?x ?[0-9]{3,4}\b"),
    FeatureRule("pack", r"\b[0-9]+ ?(?:pcs|pack|pieces)\b"),
    FeatureRule("percent", rf"\b{NUMBER} ?%"),
    FeatureRule("color", r"\b(?:black|white|silver|red|blue|green|grey|gray|yellow|pink|gold)\b"),
)
DOC_RULES = (
    FeatureRule("ip", r"\b[0-9]{1,3}(?:\.[0-9]{1,3}){3}\b"),
    FeatureRule("email", r"[A-Za-z0-9._]+@[A-Za-z0-9.]+\.[a-z]+"),
    FeatureRule("hash", r"\b[0-9a-f]{40}\b"),
    FeatureRule("card", r"\b[0-9]{4}[ -]?[0-9]{4}[ -]?[0-9]{4}[ -]?[0-9]{4}\b"),
)
STOP_WORDS = ("a", "an", "and", "by", "for", "from", "in", "of", "on", "or", "shipped", "the", "to", "with")


def strip_features(text: Column, rules=DEFAULT_RULES) -> Column:
    """The text without features, blanks closed up. The first rules that begin with a digit are tried on texts that have one only."""
    rules, plain = list(rules), text
    while rules and rules[0].regex.startswith(r"\b[0-9]"):
        text = F.regexp_replace(text, rules.pop(0).regex, " ")
    text = F.when(plain.rlike("[0-9]"), text).otherwise(plain)
    for r in rules:
        text = F.regexp_replace(text, r.regex, " ")
    return F.trim(F.regexp_replace(text, r"\s+", " "))


def features(text: Column, rules=DEFAULT_RULES) -> Column:
    """Array of (kind, raw): the hits of each rule in what the rules before it left."""
    found = []

    def hits(rule: FeatureRule, left: Column) -> Column:
        return F.transform(F.regexp_extract_all(left, F.lit(rule.regex), F.lit(0)), lambda x: F.struct(F.lit(rule.kind).alias("kind"), x.alias("raw")))

    for r in rules:
        found.append(hits(r, text))
        text = F.regexp_replace(text, r.regex, " ")
    return F.concat(*found)


def tokenize(text: Column, split_inner_punct: bool = False, lower: bool = False) -> Column:
    """Tokens in order: letters and digits, with ``-``, ``/`` and ``.`` kept between them."""
    text = F.lower(text) if lower else text
    pattern = (SPLIT_TOKEN if split_inner_punct else TOKEN).replace(r"\x{00C0}-\x{024F}", "À-ɏ")
    return F.coalesce(F.regexp_extract_all(text, F.lit(pattern), F.lit(0)), F.array().cast("array<string>"))


def drop_stopwords(tokens: Column, stop_words=STOP_WORDS) -> Column:
    return F.filter(tokens, lambda t: ~F.lower(t).isin(*stop_words))


def shape_of(text: Column) -> Column:
    """Capitals as A, other letters as a, digits as 9."""
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(text, "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "9")


def code_key(code: Column) -> Column:
    """A code without separators, in capitals."""
    return F.upper(F.regexp_replace(code, r"[^A-Za-z0-9]", ""))


def fold_accents(text: Column) -> Column:
    return F.translate(text, "àáâäãåçèéêëìíîïñòóôöõùúûüý", "aaaaaaceeeeiiiinooooouuuuy")


def char_ngrams(text: Column, n: int = 3, pad: bool = True) -> Column:
    """Distinct character n-grams of the lower-cased text, with n - 1 pad characters at both ends."""
    s = F.lower(text)
    if pad:
        s = F.concat(F.lit("#" * (n - 1)), s, F.lit("#" * (n - 1)))
    grams = F.transform(F.sequence(F.lit(1), F.length(s) - n + 1), lambda i: F.substring(s, i, F.lit(n)))
    return F.when(F.length(text) > 0, F.array_distinct(F.when(F.length(s) >= n, grams))).otherwise(F.array().cast("array<string>"))


def _share(top: Column, bottom: Column) -> Column:
    return F.coalesce(F.when(bottom > 0, top / bottom), F.lit(0.0))


def trigram_dice(a: Column, b: Column) -> Column:
    """Dice coefficient of two n-gram arrays."""
    return _share(2.0 * F.size(F.array_intersect(a, b)), F.size(a) + F.size(b))


def token_jaccard(a: Column, b: Column) -> Column:
    """Jaccard coefficient of two arrays of distinct values."""
    common = F.size(F.array_intersect(a, b))
    return _share(common.cast("double"), F.size(a) + F.size(b) - common)


trigram_jaccard = token_jaccard


def overlap(a: Column, b: Column) -> Column:
    return _share(F.size(F.array_intersect(a, b)).cast("double"), F.least(F.size(a), F.size(b)))


def containment(a: Column, b: Column) -> Column:
    return _share(F.size(F.array_intersect(a, b)).cast("double"), F.size(a))


def edit_sim(a: Column, b: Column) -> Column:
    return F.coalesce(1.0 - F.levenshtein(a, b) / F.nullif(F.greatest(F.length(a), F.length(b)), F.lit(0)), F.lit(0.0))


def price_sim(a: Column, b: Column) -> Column:
    return F.coalesce(1.0 - F.abs(a - b) / F.nullif(F.greatest(a, b), F.lit(0.0)), F.lit(0.0))


def prefix_sim(a: Column, b: Column) -> Column:
    """Length of the common prefix over the longer length."""
    n = F.least(F.length(a), F.length(b))
    same = F.size(F.filter(F.sequence(F.lit(0), n), lambda i: F.substring(a, F.lit(1), i) == F.substring(b, F.lit(1), i))) - 1
    return _share(same.cast("double"), F.greatest(F.length(a), F.length(b)))


def monge_elkan(a: Column, b: Column) -> Column:
    """Mean over a's tokens of the best edit similarity to a token of b."""
    best = F.transform(a, lambda x: F.coalesce(F.array_max(F.transform(b, lambda y: edit_sim(x, y))), F.lit(0.0)))
    return _share(F.aggregate(best, F.lit(0.0), lambda s, v: s + v), F.size(a))


def code_match(a: Column, b: Column, mode: str = "feature", missing: float = 0.0, score: Column | None = None) -> Column:
    """1 for equal codes. ``feature``: ``missing`` where a code is unknown; ``hard``: 0 there; ``fallback``: whether ``score`` is positive there."""
    equal = (code_key(a) == code_key(b)).cast("double")
    if mode == "fallback":
        return F.coalesce(equal, (score > 0).cast("double"))
    return F.coalesce(equal, F.lit(missing if mode == "feature" else 0.0))


def upc_check_digit(body: Column) -> Column:
    """Check digit of the first 11 digits."""
    digit = lambda i: F.substring(body, i, 1).cast("int")
    odd, even = sum((digit(i) for i in range(3, 12, 2)), digit(1)), sum((digit(i) for i in range(4, 11, 2)), digit(2))
    return F.pmod(10 - F.pmod(3 * odd + even, F.lit(10)), F.lit(10))


def upc_is_valid(upc: Column) -> Column:
    return F.coalesce(upc.rlike("^[0-9]{12}$") & (upc_check_digit(F.substring(upc, 1, 11)) == F.substring(upc, 12, 1).try_cast("int")), F.lit(False))


def gtin14(upc: Column) -> Column:
    return F.lpad(upc, 14, "0")


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, v: s + v)


def cosine(a: Column, b: Column) -> Column:
    return _share(dot(a, b), F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))
