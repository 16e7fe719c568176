"""Expressions that stay in the JVM: tokens, integer vectors and their cosine, page text, and masks drawn by md5."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: What parts tokens: anything but letters and digits of any script.
SEPARATORS = r"[^\p{L}\p{N}]+"
#: Fixed-point unit of cosines: sums of cosines are sums of integers and so don't depend on their order.
UNIT = 1_000_000_000


def tokens(text: Column, pattern: str = SEPARATORS, lower: bool = True) -> Column:
    """Array of tokens; null text has none."""
    text = F.coalesce(text.cast("string"), F.lit(""))
    return F.filter(F.split(F.lower(text) if lower else text, pattern), lambda x: x != "")


def tokenize(df: DataFrame, id_col: str, text_col: str = "text", pattern: str = SEPARATORS, lower: bool = True) -> DataFrame:
    """(seq_id, pos, tok), pos from 0."""
    return df.select(F.col(id_col).cast("long").alias("seq_id"), F.posexplode(tokens(F.col(text_col), pattern, lower)).alias("pos", "tok"))


def sequences(df: DataFrame, id_col: str, text_col: str = "text") -> DataFrame:
    """(seq_id, toks): one row for each text."""
    return df.select(F.col(id_col).cast("long").alias("seq_id"), tokens(F.col(text_col)).alias("toks"))


def token_vector(tok: Column, salt: str) -> Column:
    """32 odd integers from -15 to 15: the hexadecimal digits of md5(salt and token)."""
    digest = F.md5(F.concat(F.lit(salt), tok))
    return F.transform(F.sequence(F.lit(1), F.lit(32)), lambda i: F.instr(F.lit("0123456789abcdef"), F.substring(digest, i, F.lit(1))) * 2 - 17)


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x.cast("double") * y.cast("double")), F.lit(0.0), lambda s, x: s + x)


def cosine(a: Column, b: Column) -> Column:
    """Null if either vector is zero."""
    n = F.sqrt(dot(a, a) * dot(b, b))
    return F.when(n > 0, dot(a, b) / n)


def fixed(x: Column) -> Column:
    return F.floor(x * UNIT + 0.5).cast("long")


def page_text(html: Column) -> Column:
    """What a page shows: without comments, scripts, styles and tags, common entities resolved, white space collapsed."""
    x = F.coalesce(html, F.lit(""))
    for pattern in (r"(?s)<!--.*?-->", r"(?is)<script.*?</script>", r"(?is)<style.*?</style>", r"(?s)<[^>]*>"):
        x = F.regexp_replace(x, pattern, " ")
    for entity, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&nbsp;", " "), ("&amp;", "&")):
        x = F.replace(x, F.lit(entity), F.lit(char))
    return F.trim(F.regexp_replace(x, r"[ \t\r\n]+", " "))


def page_title(html: Column) -> Column:
    return F.regexp_extract(F.coalesce(html, F.lit("")), r"(?is)<title>(.*?)</title>", 1)


def draw(seed: int, *keys: Column | str) -> Column:
    """A number from 0 to 65535 that md5 draws from a seed and keys; any other engine draws the same."""
    text = F.concat_ws("|", F.lit(str(seed)), *((F.col(k) if isinstance(k, str) else k).cast("string") for k in keys))
    return F.conv(F.substring(F.md5(text), 1, 4), 16, 10).cast("int")


def mask_views(toks: DataFrame, rate: float, seed: int) -> DataFrame:
    """Two views of each token row (seq_id, pos, tok): (seq_id, view, pos, tok), tok being '[mask]' for about that share."""
    x = toks.crossJoin(toks.sparkSession.range(2).select(F.col("id").cast("int").alias("view")))
    hidden = draw(seed, "seq_id", "pos", "view") < int(rate * 65536)
    return x.select("seq_id", "view", "pos", F.when(hidden, F.lit("[mask]")).otherwise(F.col("tok")).alias("tok"))


def dropout_views(hidden: DataFrame, rate: float, seed: int) -> DataFrame:
    """Two views of hidden states (seq_id, layer, pos, h): units set to 0 for about that share; the rest is to be scaled by 1 / (1 - rate)."""
    x = hidden.crossJoin(hidden.sparkSession.range(2).select(F.col("id").cast("int").alias("view")))
    bits = F.md5(F.concat_ws("|", F.lit(str(seed)), "seq_id", "layer", "pos", "view"))
    # a hexadecimal digit for each of 32 units
    kept = F.transform("h", lambda v, i: F.when(F.instr(F.lit("0123456789abcdef"), F.substring(bits, i % 32 + 1, F.lit(1))) - 1 < int(rate * 16), F.lit(0)).otherwise(v))
    return x.select("seq_id", "layer", "view", "pos", kept.alias("h"))
