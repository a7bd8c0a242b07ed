"""The corpus pipeline: each stage applies one operator to what the one before kept."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from thriftsort.llm import jaccard_join, langid, packing, pii, queries, substring_dedup
from thriftsort.llm.common import staged, table
from thriftsort.operators.partitioning import global_rank

#: SQL can't express the trained stages; tests/llm holds the stages against plain versions.
ORACLE_SQL = None


def _apart(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """docs under numbered names, which no column of an operator meets; new names by old."""
    new = {c: f"column_{i}" for i, c in enumerate(docs.columns)}
    return docs.select(*(F.col(f"`{c}`").alias(n) for c, n in new.items())), new


def _restored(rows: DataFrame, new: dict[str, str], docs: DataFrame, text: str | None = None) -> DataFrame:
    """The columns of docs again, with the text of another column if named."""
    own = {c: F.col(n) for c, n in new.items()}
    if text:
        own["text"] = F.col(text)
        if "n_chars" in own:
            own["n_chars"] = F.length(text).cast(dict(docs.dtypes)["n_chars"])
    return rows.select(*(v.alias(c) for c, v in own.items()))


def identify_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a language (null texts, texts without a letter) go; others stay as they are.

    That holds too where no row has a usable label: then a text with a letter is of an unnamed language.
    """
    model = langid.train(docs)
    model = model if model.langs else langid.unnamed()
    plain, new = _apart(docs)
    told = langid.identify(plain, model, new["doc_id"], new["text"], keep=[n for c, n in new.items() if c != "doc_id"])
    return _restored(told.where("lang_pred <> 'und'"), new, docs)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of linked ones stays: that with the smallest id.

    Linked are texts whose sets of five-word shingles have a similarity of 0.8 or more.
    Null ids link with nothing and stay. Rows that share an id but no text are documents of their own, ranked by a
    hash of the text; of rows alike in id and text the first by the other columns stays.
    """
    link = lambda d, c: staged(jaccard_join.join(d, percent=80, shingle=5, id_col=c).where("component_id <> doc_id").select(F.col("doc_id").alias(c)))
    known = docs.where("doc_id is not null")
    twice = staged(known.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1").select("doc_id"))
    if twice.isEmpty():
        return docs.join(link(docs, "doc_id"), "doc_id", "left_anti").select(*(f"`{c}`" for c in docs.columns))
    plain, new = _apart(known)
    plain = plain.withColumn("mark", F.xxhash64(new["text"]))
    of_id = [new["doc_id"], "mark"]
    nodes = plain.groupBy(*of_id).agg(F.count("*").alias("copies"))
    ranked = staged(plain.join(global_rank(nodes, of_id, spark.sparkContext.defaultParallelism, "place"), of_id).withColumnRenamed(new["text"], "text"))
    new["text"] = "text"
    left = ranked.join(link(ranked, "place"), "place", "left_anti")
    rows = F.struct(*new.values())
    by = [F.col(n) for c, n in new.items() if "<" not in dict(docs.dtypes)[c]]
    copies = left.where("copies > 1").groupBy("place").agg(F.min_by(rows, F.struct(*by)).alias("row")).select("row.*")
    return _restored(left.where("copies = 1").select(*new.values()).unionByName(copies), new, docs).unionByName(docs.where("doc_id is null"))


def cut_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts keep their words that no earlier window of words repeats; emptied ones go.

    Null texts and texts without words stay; repeated rows and null ids keep a row each.
    """
    plain, new = _apart(docs)
    cut = substring_dedup.dedup(plain, id_col=new["doc_id"], text_col=new["text"], keep_text=True, keep=[n for c, n in new.items() if c != "text"])
    return _restored(cut.where("n_removed < n_words or n_words = 0"), new, docs, "kept")


def redact_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The kind of each personal datum stands in its place; null texts stay null."""
    plain, new = _apart(docs)
    out = pii.find(plain, new["doc_id"], new["text"], keep_text=True, keep=[n for c, n in new.items() if c != "text"])
    return _restored(out, new, docs, "redacted")


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(packing.pieces(docs, queries.tokenizer_path("word_bpe_49k.json")))


STAGES = [
    ("language", identify_language),
    ("near_duplicates", drop_near_duplicates),
    ("substrings", cut_repeats),
    ("personal_data", redact_personal_data),
    ("packing", pack_sequences),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for _, stage in STAGES[:-1]:
        docs = staged(stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)
