"""Tables and the corpora drawn from them. Every scan names the columns it needs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A run of anything but ASCII white space.
CHUNK = r"[^ \t\n\x0B\f\r]+"


def load_table(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_corpus(spark: SparkSession, path: str, fmt: str, schema: str, **options) -> DataFrame:
    """CSV, JSON lines, text, ORC or Parquet with a given schema; rows that don't fit it are kept in _corrupt."""
    reader = spark.read.format(fmt)
    if fmt in ("csv", "json"):
        reader = reader.schema(f"{schema}, _corrupt string").options(mode="PERMISSIVE", columnNameOfCorruptRecord="_corrupt", **options)
    elif fmt == "text":
        return spark.read.text(path).withColumnRenamed("value", "text")
    else:
        reader = reader.schema(schema).options(**options)
    return reader.load(path)


def sentence_id(outer: Column, inner: Column) -> Column:
    """One number for a place in a place: 30 bits are the inner one's, so no text reaches the next (a line has a byte at least, a text
    less than 2 ** 30 of them); ids of texts may go up to 2 ** 33."""
    return outer.cast("long") * F.lit(1 << 30) + inner


def sentences(df: DataFrame, id_: str, text: str = "text") -> DataFrame:
    """(sent_id, doc_id, text): the lines of each text, numbered from 1; see sentence_id()."""
    rows = df.select(F.col(id_).alias("doc_id"), F.posexplode(F.split(F.col(text), "\n")).alias("k", "text"))
    return rows.select(sentence_id(F.col("doc_id"), F.col("k") + 1).alias("sent_id"), "doc_id", "text")


def documents_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentences(load_table(spark, sf_dir, "documents", "doc_id", "text"), "doc_id")


def labelled_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, text, lang, source, quality, toxic): documents that have labels."""
    return load_table(spark, sf_dir, "documents", "doc_id", "text", "lang", "source").join(load_table(spark, sf_dir, "labels"), "doc_id")


def conversation_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(conv_id, turn, text, label): the label is the role, in alphabetical order from 0."""
    label = F.when(F.col("role") == "assistant", 0).when(F.col("role") == "system", 1).otherwise(2)
    return load_table(spark, sf_dir, "conversations").select("conv_id", "turn", "text", label.alias("label"))


# The character references that titles hold.
ENTITIES = {"&lt;": "<", "&gt;": ">", "&quot;": '"', "&#39;": "'", "&amp;": "&"}


def decoded(c: Column) -> Column:
    for k, v in ENTITIES.items():
        c = F.replace(c, F.lit(k), F.lit(v))
    return c


def page_titles(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, text, lang): titles with character references decoded, and the page's language."""
    pages = load_table(spark, sf_dir, "pages", "page_id", "html")
    title = F.regexp_extract("html", "<title>([^<]*)</title>", 1)
    return pages.select("page_id", decoded(title).alias("text"), F.regexp_extract("html", '<html lang="([a-z]+)"', 1).alias("lang"))


def benchmark_corpus(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sentences(load_table(spark, sf_dir, "benchmark", "item_id", "text"), "item_id")


def part_names(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "part", "p_partkey", "p_name")


def unsegmented_twin(corpus: DataFrame) -> DataFrame:
    """The corpus without blanks, and where they stood: gold holds the ends of all but the last word, in characters; spaced is the text with them."""
    words = F.regexp_extract_all(F.col("text"), F.lit(CHUNK), F.lit(0))
    ends = F.aggregate(words, F.array().cast("array<int>"), lambda a, w: F.array_append(a, F.coalesce(F.element_at(a, F.when(F.size(a) > 0, -1)), F.lit(0)) + F.length(w)))
    gold = F.slice(ends, 1, F.greatest(F.size(ends) - 1, F.lit(0)))
    return corpus.withColumns({"gold": gold, "spaced": F.col("text"), "text": F.array_join(words, "")})
