"""Item streams: sentences, tokens, word pairs, positional contexts, keys of tables.

All makers are narrow: generators and projections fuse into the scan's stage, and nothing is joined or shuffled. Arrays
are exploded by the outer generators: for the inner ones Spark infers a filter on the array's size, which it pushes below
the projection that makes the array, so the array would be made twice.
Streams carry ``item``, a count ``c`` and sequence columns that order the tokens.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEPARATOR = "\u0001"
SENTENCE_END = r"[.!?\n]+"
# Function words left out of pair streams, by language.
STOP_WORDS = {
    "en": "a an and are as at be by for from has he in is it its of on or she that the they this to was were will with".split(),
    "fr": "au aux avec ce dans de des du en est et il la le les ne pas pour que qui sur un une".split(),
    "de": "auf aus das dem den der des die ein eine einen er es für im in ist mit nicht sich sie und von zu".split(),
    "es": "al con de del el en es la las lo los no para por que se su un una y".split(),
}


def sentences(df: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, sid, sentence (lower case)."""
    rest = [c for c in df.columns if c != text]
    return df.select(*rest, F.posexplode_outer(F.split(F.lower(F.col(text)), SENTENCE_END)).alias("sid", "sentence")).where("sentence is not null")


def tokens(df: DataFrame, text: str = "text") -> DataFrame:
    """doc_id, sid, tokens of every sentence that has a letter."""
    own = F.regexp_extract_all(F.col("sentence"), F.lit(r"(\p{L}+)"), F.lit(1))
    return sentences(df, text).where(F.col("sentence").rlike(r"\p{L}")).withColumn("tokens", own).drop("sentence")


def drop_stop(df: DataFrame, words: list[str]) -> DataFrame:
    """Token arrays without the given words, order kept."""
    stop = F.array(*map(F.lit, words))
    return df.withColumn("tokens", F.filter("tokens", lambda t: ~F.array_contains(stop, t)))


def pair_key(a: Column, b: Column, ordered: bool = False) -> Column:
    return F.concat_ws(SEPARATOR, a, b) if ordered else F.concat_ws(SEPARATOR, F.least(a, b), F.greatest(a, b))


def window_pairs(df: DataFrame, size: int, ordered: bool = False, inclusive: bool = False) -> DataFrame:
    """Word pairs of ``size`` consecutive tokens: item, w1, w2, c and the sequence doc_id, sid, pos, dist.

    Distances run to ``size - 1``, or to ``size`` if ``inclusive``.
    """
    reach = size if inclusive else size - 1
    first = df.select("doc_id", "sid", "tokens", F.posexplode_outer("tokens").alias("pos", "a"))
    both = first.select("doc_id", "sid", "pos", "a", F.posexplode_outer(F.slice("tokens", F.col("pos") + 2, F.lit(reach))).alias("gap", "b")).where("b is not null")
    a, b = F.col("a"), F.col("b")
    w1, w2 = (a, b) if ordered else (F.least(a, b), F.greatest(a, b))
    return both.select(pair_key(a, b, ordered).alias("item"), w1.alias("w1"), w2.alias("w2"), F.lit(1).cast("bigint").alias("c"), "doc_id", "sid", "pos", (F.col("gap") + 1).alias("dist"))


def contexts(df: DataFrame, radius: int = 2) -> DataFrame:
    """Terms with positional contexts: term, ctx = word@offset, item, c, sequence."""
    first = df.select("doc_id", "sid", "tokens", F.posexplode_outer("tokens").alias("pos", "term"))
    offsets = [o for o in range(-radius, radius + 1) if o]
    near = F.array(*[F.struct(F.lit(o).alias("off"), F.get("tokens", F.col("pos") + o).alias("w")) for o in offsets])
    both = first.select("doc_id", "sid", "pos", "term", F.explode_outer(near).alias("x")).where("x.w is not null")
    ctx = F.concat(F.col("x.w"), F.lit("@"), F.col("x.off").cast("string"))
    return both.select(F.concat_ws(SEPARATOR, "term", ctx).alias("item"), "term", ctx.alias("ctx"), F.lit(1).cast("bigint").alias("c"), "doc_id", "sid", "pos", F.col("x.off").alias("dist"))


def restrict(pairs: DataFrame, seeds: DataFrame, tests: DataFrame) -> DataFrame:
    """Pairs (w1, w2) of a seed with a test word, every occurrence kept once.

    ``seeds`` is a list of a fixed few words and goes to every task; it thins the pairs before they meet the tests.
    """
    seed, test = seeds.select("word").distinct(), tests.select("word").distinct()
    flag = lambda df, name, to: df.select(F.col("word").alias(name), F.lit(True).alias(to))
    near = pairs.join(F.broadcast(flag(seed, "w1", "_s1")), "w1", "left").join(F.broadcast(flag(seed, "w2", "_s2")), "w2", "left").where("_s1 or _s2")
    both = near.join(flag(test, "w1", "_t1"), "w1", "left").join(flag(test, "w2", "_t2"), "w2", "left")
    return both.where("(_s1 and _t2) or (_s2 and _t1)").select(*pairs.columns)


def chunk(df: DataFrame, n: int = 10) -> DataFrame:
    return df.withColumn("chunk", F.pmod(F.col("doc_id"), F.lit(n)).cast("int"))


def key_stream(df: DataFrame, cols: list[str], count: str | None = None, seq: list[str] = ()) -> DataFrame:
    """Items made of a table's key columns; null keys and null counts are dropped."""
    c = F.col(count).cast("bigint") if count else F.lit(1).cast("bigint")
    item = F.concat_ws(":", *[F.col(k).cast("string") for k in cols])
    keep = df.where(" and ".join(f"`{k}` is not null" for k in [*cols, *([count] if count else [])]))
    return keep.select(item.alias("item"), c.alias("c"), *seq)


def page_text(df: DataFrame, html: str = "html") -> DataFrame:
    """Visible text of HTML pages: scripts, styles and tags removed, the common entities decoded."""
    t = F.regexp_replace(F.col(html), r"(?is)<(script|style)[^>]*>.*?</(script|style)>", " ")
    t = F.regexp_replace(t, r"<[^>]*>", " ")
    for name, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&nbsp;", " "), ("&amp;", "&")):
        t = F.replace(t, F.lit(name), F.lit(char))
    return df.withColumn("text", F.trim(F.regexp_replace(t, r"[ \t\r\n]+", " "))).drop(html)


def presum(stream: DataFrame, by: list[str]) -> DataFrame:
    """Counts of equal items summed; combined on the map side."""
    return stream.groupBy(*by).agg(F.sum("c").alias("c"))


def word_counts(df: DataFrame) -> DataFrame:
    return df.select(F.explode_outer("tokens").alias("word")).where("word is not null").groupBy("word").agg(F.count(F.lit(1)).alias("n"))
