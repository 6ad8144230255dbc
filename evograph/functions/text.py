"""Text to terms: normalisation, tokens, stop words, stems, bigrams, vocabulary, term weights. All of it built-in expressions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

TOKEN = "[a-zà-ÿ]{%d,}"

# Frequent function words by language, of three letters or more.
STOP_WORDS = {
    "en": (
        "the and that for was with are this from have not but they his her she you all were when there been one had their has its who will more "
        "which would about into could other than then them these some such only over also most between after before being where while does did our your what can may"
    ).split(),
    "fr": (
        "les des une est dans pour que qui par sur pas avec sont mais vous nous elle ils leur cette ces son ses aux "
        "comme plus tout fait être ont été sans sous entre même aussi elles dont cela quand donc très bien peut"
    ).split(),
    "de": (
        "der die und den von das mit sich des auf für ist dem nicht ein eine als auch werden aus hat dass sie nach wird bei einer "
        "einen einem eines war haben wie über noch nur oder aber vor zur zum bis mehr durch man sein wurde sind ich wir ihr kann"
    ).split(),
    "es": (
        "los las del una por con para como más pero sus este esta entre cuando muy sin sobre también hasta hay donde quien desde todo "
        "que ser son fue era han está ese esa eso nos durante todos uno les contra otros otra otro ante ellos"
    ).split(),
}
#: Texts of one language quote others, so the workflow drops the words of all.
ALL_STOP_WORDS = sorted(set().union(*STOP_WORDS.values()))
# Endings that the light stemmer takes off, longest first.
ENDINGS = {
    "en": ("ations", "ation", "ings", "ing", "edly", "ness", "ed", "es", "ly", "s"),
    "fr": ("ements", "ement", "ations", "ation", "euses", "euse", "ées", "és", "ée", "es", "s"),
    "de": ("ungen", "ung", "heiten", "heit", "keiten", "keit", "en", "er", "es", "e"),
    "es": ("aciones", "ación", "mente", "idades", "idad", "ados", "adas", "ado", "ada", "os", "as"),
}
LEAST_STEM = 4
#: Kept bigrams that are sent to all executors; more are joined by a shuffle of all bigrams of the texts.
SENT = 2_000_000


def normalize(text: Column) -> Column:
    """Lower case; everything but letters becomes a blank, blanks become one."""
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(text), "[^a-zà-ÿ]", " "), " +", " "))


def tokenize(text: Column, least: int = 3) -> Column:
    return F.regexp_extract_all(F.lower(text), F.lit(TOKEN % least), F.lit(0))


def _not_in(words: list[str]):
    return lambda token: ~token.isin(*words)


def _shortened(rule: str):
    return lambda token: F.regexp_replace(token, F.lit(rule), F.lit("$1"))


def drop_stop_words(tokens: Column, lang: Column) -> Column:
    """Tokens without the stop words of the row's language."""
    out = tokens
    for name, words in STOP_WORDS.items():
        out = F.when(lang == name, F.filter(tokens, _not_in(words))).otherwise(out)
    return out


def stem(tokens: Column, lang: Column) -> Column:
    """Takes the longest known ending off each token that keeps LEAST_STEM letters."""
    out = tokens
    for name, endings in ENDINGS.items():
        rule = f"^(.{{{LEAST_STEM},}}?)(?:{'|'.join(endings)})$"
        out = F.when(lang == name, F.transform(tokens, _shortened(rule))).otherwise(out)
    return out


def bigrams(tokens: Column) -> Column:
    pairs = F.transform(F.sequence(F.lit(0), F.size(tokens) - 2), lambda i: F.concat_ws("_", F.get(tokens, i), F.get(tokens, i + 1)))
    return F.when(F.size(tokens) >= 2, pairs).otherwise(F.array().cast("array<string>"))


def frequent_bigrams(docs: DataFrame, least: int = 5) -> DataFrame:
    """bigram, n of those that occur `least` times: one shuffle of counts summed in each task before. docs: doc_id, tokens."""
    return docs.select(F.explode(bigrams(F.col("tokens"))).alias("bigram")).groupBy("bigram").agg(F.count("*").alias("n")).where(F.col("n") >= least)


def with_bigrams(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """doc_id, term: the tokens and the kept bigrams of each document."""
    one = docs.select("doc_id", F.explode("tokens").alias("term"))
    two = docs.select("doc_id", F.explode(bigrams(F.col("tokens"))).alias("bigram"))
    return one.unionByName(two.join(kept.select("bigram"), "bigram", "left_semi").select("doc_id", F.col("bigram").alias("term")))


def collocations(docs: DataFrame, least: int = 10, min_npmi: float = 0.3) -> DataFrame:
    """bigram, n, npmi of the pairs of neighbours that occur `least` times and attract each other. docs: tokens.

    npmi, the normalised pointwise mutual information, is ln(p(ab) / (p(a) p(b))) / -ln p(ab): 1 for words that occur together only, 0 for chance.
    Counts are summed in each task before they move; two totals reach the driver.
    """
    one = docs.select(F.explode("tokens").alias("term")).groupBy("term").agg(F.count("*").alias("n"))
    pair = lambda i: F.struct(F.get(F.col("tokens"), i).alias("a"), F.get(F.col("tokens"), i + 1).alias("b"))
    pairs = docs.where(F.size("tokens") > 1).select(F.explode(F.transform(F.sequence(F.lit(0), F.size("tokens") - 2), pair)).alias("p")).groupBy("p.a", "p.b").agg(F.count("*").alias("n"))
    words, neighbours = docs.agg(F.sum(F.size("tokens").cast("long")), F.sum(F.greatest(F.size("tokens") - 1, F.lit(0)).cast("long"))).first()
    if not neighbours:
        return docs.sparkSession.createDataFrame([], "bigram string, n long, npmi double")
    side = lambda x: one.select(F.col("term").alias(x), F.col("n").alias(f"n_{x}"))
    met = pairs.where(F.col("n") >= least).join(side("a"), "a").join(side("b"), "b")
    share = F.col("n") / F.lit(float(neighbours))
    npmi = F.log(share / ((F.col("n_a") / F.lit(float(words))) * (F.col("n_b") / F.lit(float(words))))) / -F.log(share)
    return met.select(F.concat_ws("_", "a", "b").alias("bigram"), "n", F.round(npmi, 6).alias("npmi")).where(F.col("npmi") >= min_npmi)


def prepared(docs: DataFrame, keep: tuple[str, ...] = ("pub_year", "source"), lang: str | None = "lang") -> DataFrame:
    """doc_id, the columns to keep, tokens: without stop words, stemmed by the row's language where a column names it."""
    tokens = F.filter(tokenize(F.col("text")), _not_in(ALL_STOP_WORDS))
    df = docs.select("doc_id", *keep, *([lang] if lang else []), tokens.alias("tokens"))
    return df.select("doc_id", *keep, stem(F.col("tokens"), F.col(lang)).alias("tokens") if lang else F.col("tokens"))


def doc_terms(tokens: DataFrame, keep: tuple[str, ...] = ("pub_year", "source"), kept: DataFrame | None = None) -> DataFrame:
    """doc_id, the columns to keep, term, tf: of the tokens and of the bigrams that are kept. tokens: from `prepared`."""
    one = tokens.select("doc_id", *keep, F.explode("tokens").alias("term"))
    if kept is not None:
        two = tokens.select("doc_id", *keep, F.explode(bigrams(F.col("tokens"))).alias("term"))
        own = kept.select(F.col("bigram").alias("term"))
        own = F.broadcast(own) if own.count() <= SENT else own
        one = one.unionByName(two.join(own, "term", "left_semi").select("doc_id", *keep, "term"))
    return one.groupBy("doc_id", *keep, "term").agg(F.count("*").alias("tf"))


def vocabulary(terms: DataFrame, n_docs: int, min_df: int = 4, max_share: float = 0.25, size: int | None = None) -> DataFrame:
    """term, df, cf of the terms in at least min_df documents and at most max_share of them; the `size` most frequent ones."""
    found = terms.groupBy("term").agg(F.count("*").alias("df"), F.sum("tf").alias("cf")).where((F.col("df") >= min_df) & (F.col("df") <= max_share * n_docs))
    return found.orderBy(F.desc("df"), "term").limit(size) if size else found


def weighted(terms: DataFrame, vocab: DataFrame, n_docs: int, weight: str = "tf") -> DataFrame:
    """doc_id, term and the weight, tf or tf-idf, of terms in the vocabulary."""
    joined = terms.join(vocab.select("term", "df"), "term")
    value = F.col("tf").cast("double") if weight == "tf" else F.col("tf") * F.log(F.lit(float(n_docs)) / F.col("df"))
    return joined.withColumn("weight", value)
