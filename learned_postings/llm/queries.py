"""The registered queries of this subpackage: opN_<name> and pipeline."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from .common import table


def op1_hilbert_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .packing import pack

    return pack(table(spark, sf_dir, "documents"))


def op2_rotation_codes(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .vector_dedup import near_vectors

    return near_vectors(table(spark, sf_dir, "embeddings"))


def op3_positional_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .decontamination import contamination

    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language_id import predict, train
    from .quality import held_out

    docs = table(spark, sf_dir, "documents")
    model = train(docs.where(~held_out()))
    return predict(docs, model).select("doc_id", held_out().alias("held_out"), "lang_pred", "score")


def op5_gear_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substring_dedup import dedup_substrings

    return dedup_substrings(table(spark, sf_dir, "documents"))


def op6_nbsvm_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .quality import held_out, score, train

    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = train(docs, labels.where(~held_out()))
    return score(docs, model).select("doc_id", held_out().alias("held_out"), "score", "predicted")


def op7_warc_normaliser(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import round_trip

    return round_trip(table(spark, sf_dir, "pages")).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .token_counts import token_counts

    return token_counts(table(spark, sf_dir, "documents")).drop("n_chunks")


def op9_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .minhash_dedup import MinHashConfig, near_duplicates

    return near_duplicates(table(spark, sf_dir, "documents"), MinHashConfig(words=4))


def op10_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .html_text import extract

    return extract(table(spark, sf_dir, "pages"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {
    "pipeline": pipeline,
    "op1_hilbert_packing": op1_hilbert_packing,
    "op2_rotation_codes": op2_rotation_codes,
    "op3_positional_index": op3_positional_index,
    "op4_language_id": op4_language_id,
    "op5_gear_chunks": op5_gear_chunks,
    "op6_nbsvm_quality": op6_nbsvm_quality,
    "op7_warc_normaliser": op7_warc_normaliser,
    "op8_token_counts": op8_token_counts,
    "op9_minhash_near_dedup": op9_minhash_near_dedup,
    "op10_html_text": op10_html_text,
}
