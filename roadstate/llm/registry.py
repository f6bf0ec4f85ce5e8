"""The queries of the training-data operators and the SQL that checks them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from roadstate import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roadstate.llm import additive, chat, htmlcrf, idstore, langid, packing, simhash, syncmers, toxicity, wordtable
from roadstate.runtime import read_table, shared_dir


def op1_additive_ann(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "embeddings")
    return additive.search(rows, rows.where("vec_id % 20 = 0"))


def op2_perspectives(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat.rotate(read_table(spark, sf_dir, "conversations"))


def op3_syncmers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmers.with_edits(read_table(spark, sf_dir, "documents"))


def op4_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.near_duplicates(read_table(spark, sf_dir, "documents"))


def op5_html_crf(spark: SparkSession, sf_dir: str) -> DataFrame:
    return htmlcrf.extract(read_table(spark, sf_dir, "pages"))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(read_table(spark, sf_dir, "documents"), near=True)


def language_model(docs: DataFrame) -> langid.LanguageModel | None:
    """Learned from the rows that are not held out: crc32 of the id as text, mod 4, is not 2."""
    return langid.fit(docs, learn_from=toxicity.fold("doc_id", 4) != 2)


def op7_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    found = langid.predict(docs, language_model(docs))
    return found.select("doc_id", F.coalesce(toxicity.fold("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")


def op8_id_store(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    path = f"{shared_dir(spark)}/roadstate/id-store-{uuid.uuid4().hex}"
    idstore.write(docs, path, _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)
    found = idstore.Store(spark, path).fetch(idstore.keys_of(docs))
    doc_id = F.when(F.col("id") != idstore.NULL_KEY, F.col("id"))
    return found.select(doc_id.alias("doc_id"), "start", F.col("n").alias("n_tokens"), F.crc32("ids").alias("ids_crc32"))


def op10_word_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = wordtable.encode(read_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"), out_col="decoded")
    n = (F.octet_length("ids") / 4).cast("long")
    return found.select("doc_id", n.alias("n_tokens"), F.sha2("ids", 256).alias("ids_sha256"), F.sha2("decoded", 256).alias("decoded_sha256"))


def toxicity_model(docs: DataFrame, labels: DataFrame) -> toxicity.ToxicityModel:
    """Learned from the rows that are not held out: crc32 of the id as text, mod 3, is not 1."""
    return toxicity.fit(docs, labels, learn_from=toxicity.fold("doc_id", 3) != 1)


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = read_table(spark, sf_dir, "documents")
    found = toxicity.score(docs, toxicity_model(docs, read_table(spark, sf_dir, "labels")))
    return found.select(
        "doc_id", F.coalesce(toxicity.fold("doc_id", 3) == 1, F.lit(False)).alias("held_out"), "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).alias("predicted")
    )


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_additive_ann": op1_additive_ann,
    "op2_perspectives": op2_perspectives,
    "op3_syncmers": op3_syncmers,
    "op4_simhash": op4_simhash,
    "op5_html_crf": op5_html_crf,
    "op6_packing": op6_packing,
    "op7_langid": op7_langid,
    "op8_id_store": op8_id_store,
    "op9_toxicity": op9_toxicity,
    "op10_word_bpe": op10_word_bpe,
}

ORACLES: dict[str, str] = {
    "op2_perspectives": chat.ROTATE_SQL,
}
