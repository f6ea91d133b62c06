"""Corpora: from texts, pages, conversations and pairs of keys to tokens (doc, pos, word, wpos), and what describes them."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from topicforge.functions.draws import md5_uniform
from topicforge.plans.lineage import cut
from topicforge.plans.ordering import numbered, spread

LETTERS = "[a-z]+"


def table(spark, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tokenize(df: DataFrame, doc: str, text: str, pattern: str = LETTERS, min_len: int = 1, lower: bool = True) -> DataFrame:
    """(doc, pos, term): every match of the pattern, positions dense from 0 before short terms go."""
    body = F.lower(F.col(text)) if lower else F.col(text)
    terms = F.regexp_extract_all(body, F.lit(pattern), F.lit(0))
    if min_len > 1:
        terms = F.filter(terms, lambda t: F.char_length(t) >= min_len)
    rows = spread(df.select(doc, text))
    return rows.select(F.col(doc).cast("long").alias("doc"), F.posexplode(terms).alias("pos", "term"))


# What HTML hides from readers, and the five character references that every page may hold.
_HIDDEN = r"(?is)<(script|style|head)\b.*?</\1\s*>|<!--.*?-->"
_TAGS = r"(?s)<[^>]*>"
_REFERENCES = (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&"))


def strip_html(html: Column) -> Column:
    out = F.regexp_replace(F.regexp_replace(html, _HIDDEN, " "), _TAGS, " ")
    for ref, char in _REFERENCES:
        out = F.replace(out, F.lit(ref), F.lit(char))
    return out


def join_turns(conversations: DataFrame) -> DataFrame:
    """(doc, text): the turns of a conversation in order, a line each."""
    turns = F.array_sort(F.collect_list(F.struct("turn", "role", "text")))
    return conversations.groupBy(F.col("conv_id").alias("doc")).agg(F.concat_ws("\n", F.transform(turns, lambda t: t["text"])).alias("text"))


def corpus_from_pairs(df: DataFrame, doc: str, word: str, order_cols: list[str]) -> DataFrame:
    """(doc, pos, word, wpos) from any two keys, in the order given; positions are dense from 0."""
    in_doc = Window.partitionBy(doc).orderBy(*[c for c in order_cols if c != doc])
    in_word = Window.partitionBy(word).orderBy(*dict.fromkeys([doc, *[c for c in order_cols if c != word]]))
    return df.select(
        F.col(doc).cast("long").alias("doc"), (F.row_number().over(in_doc) - 1).alias("pos"),
        F.col(word).cast("int").alias("word"), (F.row_number().over(in_word) - 1).cast("long").alias("wpos"),
    )


BASKET_ORDER = ["l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]


def baskets(spark, sf_dir: str) -> DataFrame:
    """Orders as documents, parts as words."""
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_linenumber", "l_suppkey", "l_extendedprice")
    return corpus_from_pairs(items, "l_orderkey", "l_partkey", BASKET_ORDER)


def event_words(spark, sf_dir: str) -> DataFrame:
    """(doc, term): what users did, each event a word of its type and the k of its properties."""
    k = F.get_json_object("props", "$.k")
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("doc"), F.concat_ws(":", "event_type", k).alias("term"))


def to_bow(tokens: DataFrame, word: str = "word") -> DataFrame:
    return tokens.groupBy("doc", word).agg(F.count(F.lit(1)).alias("count"))


def from_bow(bow: DataFrame, word: str = "word") -> DataFrame:
    """(doc, word): a row for each occurrence."""
    return bow.filter("count > 0").select("doc", word, F.explode(F.sequence(F.lit(1).cast("long"), F.col("count"))).alias("_n")).drop("_n")


def _frequency_classes(counts: DataFrame) -> DataFrame:
    """(freq, terms, above, tokens_above): how many terms have each frequency, and what the more frequent ones add up to.

    One row for each distinct frequency, however many terms there are.
    """
    per = counts.groupBy("freq").agg(F.count(F.lit(1)).alias("terms"))
    above = Window.orderBy(F.col("freq").desc()).rowsBetween(Window.unboundedPreceding, -1)
    zero = F.lit(0).cast("long")
    return per.select(
        "freq", "terms", F.coalesce(F.sum("terms").over(above), zero).alias("above"), F.coalesce(F.sum(F.col("terms") * F.col("freq")).over(above), zero).alias("tokens_above")
    )


def build_vocab(tokens: DataFrame, min_count: int = 1, max_size: int | None = None) -> DataFrame:
    """(word, term, freq): ids dense from 0 in falling order of frequency, ties by term; all terms, or the first max_size.

    The frequency at which max_size is reached comes from the frequency classes,
    so that only max_size terms, and those as frequent as the last, are sorted.
    Without it the terms are sorted in ranges, each numbered by a task of its own.
    """
    return vocab_of(term_freqs(tokens), min_count, max_size)


def vocab_of(freqs: DataFrame, min_count: int = 1, max_size: int | None = None) -> DataFrame:
    """As `build_vocab`, from (term, freq)."""
    counts = freqs.filter(F.col("freq") >= min_count)
    order = [F.col("freq").desc(), F.col("term")]
    if max_size is None:
        return numbered(counts, order).select(F.col("row").cast("int").alias("word"), "term", "freq")
    least = _frequency_classes(counts).filter(F.col("above") < max_size).agg(F.min("freq")).first()[0]
    ranked = counts.filter(F.col("freq") >= (least or 0)).select((F.row_number().over(Window.orderBy(*order)) - 1).cast("int").alias("word"), "term", "freq")
    return ranked.filter(F.col("word") < max_size)


def drop_stopwords(tokens: DataFrame, top_n: int) -> DataFrame:
    """Tokens whose term is not among the top_n most frequent."""
    top = tokens.groupBy("term").agg(F.count(F.lit(1)).alias("freq")).orderBy(F.col("freq").desc(), "term").limit(top_n).select("term")
    return tokens.join(F.broadcast(top), "term", "left_anti").select(*tokens.columns)  # top_n rows


def encode(tokens: DataFrame, vocab: DataFrame) -> DataFrame:
    """(doc, pos, word); terms outside the vocabulary go."""
    return tokens.join(vocab, "term").select("doc", "pos", "word")


#: A vocabulary of at most so many terms is broadcast; a larger one meets the tokens by term.
BROADCAST_TERMS = 500_000


def encoded(tokens: DataFrame, stop: int = 100, min_count: int = 5) -> tuple[DataFrame, int, int]:
    """((doc, pos, word), words, tokens) without the `stop` most frequent terms and those seen less than min_count times.

    Texts are read twice, to count terms and, by whoever reads the result, to encode
    them; terms are counted once.  Positions are as they were.
    """
    freqs = cut(term_freqs(tokens))
    top = freqs.orderBy(F.col("freq").desc(), "term").limit(stop).select("term")
    vocab = cut(vocab_of(freqs.join(F.broadcast(top), "term", "left_anti"), min_count))  # stop rows
    size = vocab.agg(F.count(F.lit(1)).alias("v"), F.coalesce(F.sum("freq"), F.lit(0)).alias("t")).first()
    if size["v"] <= BROADCAST_TERMS:  # then no term of a text is ever exchanged
        return encode(tokens, F.broadcast(vocab)), size["v"], size["t"]
    return encode(tokens.join(F.broadcast(top), "term", "left_anti"), vocab), size["v"], size["t"]


def prepared(tokens: DataFrame, stop: int = 100, min_count: int = 5) -> DataFrame:
    """(doc, pos, word, wpos) of what `encoded` leaves, both positions dense; only numbers are kept on the way."""
    return cut(index_positions(encoded(tokens, stop, min_count)[0]))


def index_positions(tokens: DataFrame, slices: int | None = None) -> DataFrame:
    """(doc, pos, word, wpos), both positions dense, by two-level prefix counts on the word side.

    A word's tokens are counted per slice of documents first, so a very frequent
    word is numbered by many tasks and not by one window.
    """
    slices = slices or max(64, int(tokens.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    dense = cut(tokens.withColumn("pos", (F.row_number().over(Window.partitionBy("doc").orderBy("pos")) - 1).cast("int")))  # read three times below
    bound = dense.agg(F.min("doc").alias("lo"), F.max("doc").alias("hi")).first()
    lo, hi = (bound["lo"] or 0), (bound["hi"] or 0)
    width = max(1.0, (hi - lo + 1) / slices)
    # in doubles: ids may be hashes, whose differences pass a long; rounding keeps the order of slices
    part = F.floor((F.col("doc").cast("double") - F.lit(float(lo))) / F.lit(width)).cast("int")
    dense = dense.withColumn("part", part)
    counted = dense.groupBy("word", "part").agg(F.count(F.lit(1)).alias("n"))
    before = F.coalesce(F.sum("n").over(Window.partitionBy("word").orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    base = counted.select("word", "part", before.alias("base"))
    inside = F.row_number().over(Window.partitionBy("word", "part").orderBy("doc", "pos")) - 1
    return dense.withColumn("inside", inside).join(base, ["word", "part"]).select("doc", "pos", "word", (F.col("base") + F.col("inside")).alias("wpos"))


def corpus_stats(tokens: DataFrame, term: str = "term") -> DataFrame:
    """One row: documents d, tokens t, words v, tokens a document."""
    return tokens.agg(
        F.countDistinct("doc").alias("d"), F.count(F.lit(1)).alias("t"), F.countDistinct(term).alias("v"),
        F.round(F.count(F.lit(1)) / F.countDistinct("doc"), 6).alias("t_per_d"),
    )


def doc_lengths(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("doc").agg(F.count(F.lit(1)).alias("length"))


def term_freqs(tokens: DataFrame, term: str = "term") -> DataFrame:
    return tokens.groupBy(term).agg(F.count(F.lit(1)).alias("freq"))


def zipf_profile(freqs: DataFrame, term: str = "term") -> DataFrame:
    """(term, freq, rank, cum_share) in falling order of frequency."""
    total = freqs.agg(F.sum("freq")).first()[0] or 1
    ranked = numbered(freqs, [F.col("freq").desc(), F.col(term)], ("freq",))
    return ranked.select(term, "freq", (F.col("row") + 1).cast("int").alias("rank"), F.round(F.col("upto_freq") / F.lit(total), 9).alias("cum_share"))


def head_coverage(freqs: DataFrame, share: float = 0.8, line: int = 64, term: str = "term") -> DataFrame:
    """One row: how many of the most frequent words hold that share of all tokens, and the bytes of a cache line for each.

    Words of one frequency are alike, so frequency classes decide it.
    """
    total = F.sum(F.col("terms") * F.col("freq")).over(Window.partitionBy())
    need = F.ceil((total * F.lit(share) - F.col("tokens_above")) / F.col("freq")).cast("long")
    head = _frequency_classes(freqs).select("freq", F.greatest(F.lit(0).cast("long"), F.least("terms", need)).alias("n"))
    return head.agg(F.sum("n").alias("words"), F.sum(F.col("n") * F.col("freq")).alias("tokens"), (F.sum("n") * line).alias("bytes"))


def subset_docs(tokens: DataFrame, frac: float, seed: int = 42) -> DataFrame:
    """The tokens of a share of the documents, the same ones in every run."""
    return tokens.filter(md5_uniform("subset", seed, F.col("doc")) < F.lit(frac))


def _planted_topics(v: int, k: int, beta: float, seed: int):
    import numpy as np

    return np.random.default_rng([seed, 1]).dirichlet([beta] * v, size=k)


def generate_tokens(docs: DataFrame, v: int, k: int, alpha: float, beta: float, seed: int = 42) -> DataFrame:
    """(doc, pos, word, true_z) for the given (doc, length), a row each document; ids from 0 on.  Each document has a generator of its own."""
    import numpy as np
    import pandas as pd

    cumulative = np.cumsum(_planted_topics(v, k, beta, seed), 1)
    flat = (cumulative + np.arange(k)[:, None]).reshape(-1)

    def make(batches):
        for pdf in batches:
            for doc, length in zip(pdf["doc"].tolist(), pdf["length"].tolist(), strict=True):
                rng = np.random.default_rng([seed, 2, doc])
                z = rng.choice(k, size=length, p=rng.dirichlet([alpha] * k))
                word = np.clip(np.searchsorted(flat, z + rng.random(length), side="right") - z * v, 0, v - 1)
                yield pd.DataFrame({"doc": doc, "pos": np.arange(length), "word": word, "true_z": z})

    return docs.mapInPandas(make, "doc long, pos int, word int, true_z int")


def generate_corpus(spark, d: int, v: int, k: int, length: int, alpha: float, beta: float, seed: int = 42, slices: int = 4):
    """(tokens with true_z, theta, phi) by the generative story; documents are made in parallel, each by its own generator."""
    import numpy as np

    phi = _planted_topics(v, k, beta, seed)
    docs = spark.range(0, d, 1, slices).select(F.col("id").alias("doc"), F.lit(length).alias("length"))
    tokens = generate_tokens(docs, v, k, alpha, beta, seed)
    theta = spark.createDataFrame(
        [(i, t, float(p)) for i in range(d) for t, p in enumerate(np.random.default_rng([seed, 2, i]).dirichlet([alpha] * k))], "doc long, topic int, p double"
    )
    words = spark.createDataFrame([(t, w, float(phi[t, w])) for t in range(k) for w in range(v)], "topic int, word int, p double")
    return tokens, theta, words
