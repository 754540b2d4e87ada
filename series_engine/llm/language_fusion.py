"""Language identification by Bayesian evidence fusion.

A document's evidence: likelihoods of its byte trigrams, its declared language (a column, or ``lang``/``<html
lang>`` markup in the text), the address suffix of its host, and a prior for the host. Host priors come from
one grouped aggregation of the text evidence, smoothed towards the host's domain and that towards all
documents, so that a host with few documents leans on what stands above it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, row_key, sliced, without

SLOTS = 1 << 16
UNKNOWN = "und"
EVIDENCE = ("text", "lang", "source")
# fixed values: languages that address suffixes stand for
SUFFIXES = {"de": "de", "at": "de", "fr": "fr", "es": "es", "mx": "es", "ar": "es", "uk": "en", "us": "en", "au": "en", "ie": "en", "it": "it", "nl": "nl", "pt": "pt", "br": "pt"}


def trigram_slots(text: bytes) -> np.ndarray:
    b = np.frombuffer(b" " + text.lower() + b" ", np.uint8).astype(np.uint32)
    b = np.where(((b >= 97) & (b <= 122)) | (b >= 128), b, 32).astype(np.uint32)
    if len(b) < 3:
        return np.zeros(0, np.uint32)
    h = (b[:-2] * np.uint32(0x9E3779B1)) ^ (b[1:-1] * np.uint32(0x85EBCA6B)) ^ (b[2:] * np.uint32(0xC2B2AE35))
    h = (h ^ (h >> 15)) & np.uint32(SLOTS - 1)
    return h[(b[:-2] != 32) | (b[1:-1] != 32)]


def train_trigrams(rows: list[tuple[str, str]]) -> tuple[list[str], np.ndarray]:
    """``(text, language)`` -> languages and log-probabilities of slots; the last column is a flat background."""
    langs = sorted({lang for _, lang in rows})
    counts = np.zeros((SLOTS, len(langs)))
    for text, lang in rows:
        counts[:, langs.index(lang)] += np.bincount(trigram_slots(text.encode()), minlength=SLOTS)
    logp = np.log((counts + 0.05) / (counts.sum(axis=0) + 0.05 * SLOTS))
    return langs, np.hstack([logp, np.full((SLOTS, 1), -np.log(SLOTS))]).astype(np.float32)


def sample_rows(docs: DataFrame, per_language: int) -> list[tuple[str, str]]:
    """At most ``per_language`` labelled texts of every language, chosen by the hash of their ids; the ids are chosen
    from two narrow columns, then only their texts are read."""
    labelled = docs.where("lang is not null and doc_id is not null and text is not null")
    at = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    ids = [(r["doc_id"],) for r in labelled.select("lang", "doc_id").withColumn("at", at).where(F.col("at") <= per_language).select("doc_id").collect()]
    chosen = docs.sparkSession.createDataFrame(ids, "doc_id long").distinct()
    return [(r["text"], r["lang"]) for r in labelled.join(F.broadcast(chosen), "doc_id", "left_semi").select("text", "lang").limit(4 * max(1, len(ids))).collect()]


def _score(langs: list[str], logp: np.ndarray, sharpness: float, most: int):
    """Text log-likelihoods per language. Trigrams overlap, so their sum is scaled down: at most ``most`` of them
    count as independent."""

    def kernel(batches):
        for batch in sliced(batches):
            scores, letters = [], []
            for t in batch.column("text").to_pylist():
                slots = trigram_slots(t or b"")
                letters.append(len(slots))
                if len(slots):
                    mean = logp[slots].mean(axis=0, dtype=np.float64)
                    scores.append((mean * min(len(slots), most) * sharpness).tolist())
                else:
                    scores.append([0.0] * logp.shape[1])
            names = ["doc_id", "row", "host", "declared", "suffix"]
            yield pa.record_batch([*(batch.column(c) for c in names), pa.array(letters, pa.int64()), pa.array(scores, pa.list_(pa.float64()))], names=[*names, "letters", "loglik"])

    return kernel


def judged(docs: DataFrame, per_language: int = 300, sharpness: float = 0.2, most: int = 400, smoothing: float = 20.0, trust: float = 0.9, accept: float = 0.5, unknown: float = 0.5) -> DataFrame:
    """As ``identify``, with ``row``: the key of the columns that the verdict is on."""
    schema = "doc_id long, row long, language string, posterior double, text_language string, host_prior double, accepted boolean"
    names = set(docs.columns)
    col = lambda c: F.col(c).cast("string") if c in names else F.lit(None).cast("string")
    docs = docs.select("doc_id", row_key(*[c for c in EVIDENCE if c in names]).alias("row"), "text", col("lang").alias("lang"), col("source").alias("source"))
    langs, logp = train_trigrams(sample_rows(docs, per_language) or [("", UNKNOWN)])
    if langs == [UNKNOWN]:
        return docs.select("doc_id", "row", F.lit(UNKNOWN).alias("language"), F.lit(0.0).alias("posterior"), F.lit(UNKNOWN).alias("text_language"), F.lit(0.0).alias("host_prior"), F.lit(False).alias("accepted"))
    markup = F.regexp_extract("text", r"(?i)<html[^>]*\blang\s*=\s*[\"']?([a-z]{2})", 1)
    suffix = F.regexp_extract("source", r"(?i)^(?:https?://)?[^/:?#\s]*\.([a-z]{2})(?:[/:?#]|$)", 1)
    suffixes = F.create_map(*[F.lit(x) for kv in SUFFIXES.items() for x in kv])
    evidence = docs.select(
        "doc_id",
        "row",
        F.coalesce(F.regexp_extract("source", r"^(?:[a-z]+://)?([^/?#\s]*)", 1), F.lit("")).alias("host"),
        F.lower(F.coalesce(F.substring("lang", 1, 2), F.when(markup != "", markup))).alias("declared"),
        F.try_element_at(suffixes, F.lower(suffix)).alias("suffix"),
        F.coalesce("text", F.lit("")).cast("binary").alias("text"),
    )
    scored = materialize(
        evidence.mapInArrow(_score(langs, logp, sharpness, most), "doc_id long, row long, host string, declared string, suffix string, letters long, loglik array<double>"), "language-scores"
    )
    names_array = F.array(*map(F.lit, langs))
    top = F.expr(f"array_position(slice(loglik, 1, {len(langs)}), array_max(slice(loglik, 1, {len(langs)}))) - 1")
    votes = (
        scored.where("letters > 0")
        .select("host", F.regexp_extract("host", r"([^.]*\.[^.]*)$", 1).alias("domain"), top.cast("int").alias("k"))
        .groupBy("host", "domain")
        .agg(*[F.sum(F.when(F.col("k") == k, 1).otherwise(0)).cast("double").alias(f"h{k}") for k in range(len(langs))], F.count("*").cast("double").alias("h"))
    )
    domains = votes.groupBy("domain").agg(*[F.sum(f"h{k}").alias(f"d{k}") for k in range(len(langs))], F.sum("h").alias("d"))
    world = domains.agg(*[F.sum(f"d{k}").alias(f"w{k}") for k in range(len(langs))], F.sum("d").alias("w"))
    worldly = lambda k: (F.coalesce(f"w{k}", F.lit(0.0)) + 1.0) / (F.coalesce("w", F.lit(0.0)) + float(len(langs)))
    domestic = lambda k: (F.col(f"d{k}") + smoothing * worldly(k)) / (F.col("d") + smoothing)
    prior = lambda k: (F.col(f"h{k}") + smoothing * domestic(k)) / (F.col("h") + smoothing)
    priors = (
        votes.join(domains, "domain").crossJoin(F.broadcast(world))  # one row
        .select("host", F.array(*[prior(k) for k in range(len(langs))]).alias("prior"))
    )
    hit = (1 - trust) / max(1, len(langs))
    fused = (
        scored.join(priors, "host", "left")
        .withColumn("prior", F.coalesce("prior", F.array(*[F.lit(1.0 / len(langs))] * len(langs))))
        .withColumn(
            "logpost",
            F.array(*[
                F.col("loglik")[k] + F.log(F.col("prior")[k])
                + F.when(F.col("declared").isin(langs), F.log(F.when(F.col("declared") == lang, trust + hit).otherwise(hit))).otherwise(0.0)
                + F.when(F.col("suffix").isin(langs), F.log(F.when(F.col("suffix") == lang, trust + hit).otherwise(hit))).otherwise(0.0)
                for k, lang in enumerate(langs)
            ]),
        )
        .withColumn("none", F.col("loglik")[len(langs)] + float(np.log(unknown)) + F.when(F.col("declared").isin(langs), float(np.log(hit))).otherwise(0.0) + F.when(F.col("suffix").isin(langs), float(np.log(hit))).otherwise(0.0))
        .withColumn("best", F.array_max("logpost"))
        .withColumn("at", (F.array_position("logpost", F.col("best")) - 1).cast("int"))
        .withColumn("posterior", 1 / (F.aggregate("logpost", F.lit(0.0), lambda s, x: s + F.exp(x - F.col("best"))) + F.exp(F.least(F.col("none") - F.col("best"), F.lit(50.0)))))
    )
    known = (F.col("letters") > 0) & (F.col("best") > F.col("none"))
    accepted = known & (F.col("posterior") >= accept)
    return fused.select(
        "doc_id",
        "row",
        F.when(known, names_array[F.col("at")]).otherwise(UNKNOWN).alias("language"),
        "posterior",
        F.when(F.col("letters") > 0, names_array[top.cast("int")]).otherwise(UNKNOWN).alias("text_language"),
        F.col("prior")[F.col("at")].alias("host_prior"),
        accepted.alias("accepted"),
    ).to(_schema(schema))


def _schema(ddl: str):
    from pyspark.sql.types import StructType

    return StructType.fromDDL(ddl)


def identify(docs: DataFrame, **options) -> DataFrame:
    """``docs(doc_id, text, lang, source)`` -> ``doc_id, language, posterior, text_language, host_prior, accepted``.

    A text without letters (null or empty among them) has no evidence of its own: it is ``und`` and not
    accepted, as is one that a flat background (a class of its own, of prior ``unknown``, that no declaration or suffix
    speaks for) explains better than every language does with all its evidence, or whose posterior is under ``accept``. Null ``lang`` or ``source`` give no evidence. Without labelled rows all is ``und``. One row
    per input row; an empty table gives an empty result. ``per_language`` bounds the training sample; host
    counts cover all documents.
    """
    return judged(docs, **options).drop("row")


def keep_identified(docs: DataFrame, **options) -> DataFrame:
    """Rows of ``docs`` whose language is identified, all columns kept; rejected documents go.

    The verdict is on a row's own text, ``lang`` and ``source``: rows that share its ``doc_id`` (a null one too) but not these
    are judged for themselves, rows that repeat them go or stay together. An empty table stays empty.
    """
    gone = judged(docs, **options).where(~F.col("accepted")).select("doc_id", "row")
    return without(docs, gone, [c for c in EVIDENCE if c in docs.columns], "unidentified")
