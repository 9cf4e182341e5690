"""The queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sketchpress.llm import audio_features, chat_snapshots, golay_simhash, lexicon_bpe, license_rules, line_frequency, quality_neighbours, repeated_windows, source_mixing, warc_reader
from sketchpress.llm.store import shared_folder

Query = Callable[[SparkSession, str], DataFrame]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return quality_neighbours.classify(docs, quality_neighbours.fit(docs, _table(spark, sf_dir, "labels"))).drop("text")


def op2_audio_features(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The tables hold no sound: the bytes of each whole text stand for a recording, as samples of 8 bits at 22,050 Hz.

    The tensors are stored in the shared folder; the rows, with the spans of segments, are what is read back from there.
    """
    docs = _table(spark, sf_dir, "documents")
    samples = F.when(F.length("text") > 0, F.col("text").cast("binary"))
    folder = f"{shared_folder(spark)}/tensors-{uuid.uuid4().hex}"
    audio_features.write_tensors(audio_features.log_mel(docs.select("doc_id", audio_features.wav_bytes(samples, 22_050).alias("audio"))), folder)
    return audio_features.read_tensors(spark, folder)


def op3_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "source", "text")
    return line_frequency.clean(docs).drop("text")


OP3_SQL = """
WITH lines AS (
  SELECT d.doc_id, d.source, i, string_split(d.text, chr(10))[i] AS line
  FROM documents d, range(1, len(string_split(d.text, chr(10))) + 1) r(i)
), normal AS (
  SELECT *, trim(regexp_replace(regexp_replace(lower(line), '[0-9]', '0', 'g'), '[ \\t\\r]+', ' ', 'g')) AS form FROM lines
), counts AS (
  SELECT source, form, count(DISTINCT doc_id) AS documents FROM normal WHERE length(form) >= 10 GROUP BY source, form
), sizes AS (
  SELECT source, count(DISTINCT doc_id) AS of_all FROM documents GROUP BY source
), frequent AS (
  SELECT c.source, c.form FROM counts c JOIN sizes s ON c.source = s.source WHERE documents > 10 AND documents * 50 > of_all
)
SELECT n.doc_id, n.source, count(*)::INTEGER AS n_lines, (count(*) FILTER (f.form IS NOT NULL))::INTEGER AS n_removed,
  coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (f.form IS NULL), '') AS kept_text,
  trim(coalesce(string_agg(line, '' ORDER BY i) FILTER (f.form IS NULL), '')) <> ''
    AND coalesce(sum(length(line)) FILTER (f.form IS NULL), 0) * 100 >= sum(length(line)) * 30 AS keep
FROM normal n LEFT JOIN frequent f ON n.source = f.source AND n.form = f.form
GROUP BY n.doc_id, n.source
"""


def op4_golay_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return golay_simhash.near_duplicates(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op5_lexicon_bpe(spark: SparkSession, sf_dir: str, vocabulary: str = lexicon_bpe.VOCABULARY) -> DataFrame:
    docs = _table(spark, sf_dir, "documents").select("doc_id", "text")
    return lexicon_bpe.encode(docs, lexicon_bpe.build_lexicon(docs, vocabulary), vocabulary).drop("text")


def op6_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """As many tokens as the documents have, shared by the roots of the sources' tokens; labels give the weights."""
    docs, labels = _table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels")
    judged = labels.groupBy("doc_id").agg(F.min("quality").alias("quality"))
    counted = docs.select("doc_id", "source", source_mixing.word_count(F.col("text")).cast("long").alias("n_tokens"))
    rows = counted.join(judged, "doc_id", "left")
    weight = F.when(F.col("quality") == 1, 1.0).when(F.col("quality") == 0, 0.25).otherwise(0.5)
    total = counted.agg(F.sum("n_tokens")).first()[0] or 0
    taken = source_mixing.copies(rows, budget=total, weight=weight, tokens=F.col("n_tokens"))
    return taken.select("doc_id", "source", "n_tokens", F.col("_copies").alias("copies"))


OP6_SQL = """
WITH counted AS (
  SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^ \\t\\r\\n]+'))::BIGINT AS n_tokens FROM documents
), judged AS (
  SELECT doc_id, min(quality) AS quality FROM labels GROUP BY doc_id
), keyed AS (
  SELECT c.*, floor(-ln((('0x' || substr(md5('0:' || c.doc_id::VARCHAR), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0)
      / CASE WHEN quality = 1 THEN 1.0 WHEN quality = 0 THEN 0.25 ELSE 0.5 END * 1099511627776.0)::BIGINT AS k
  FROM counted c LEFT JOIN judged j ON c.doc_id = j.doc_id WHERE n_tokens > 0
), totals AS (
  SELECT source, sum(n_tokens)::HUGEINT AS total, ceil(sqrt(sum(n_tokens)::DOUBLE))::HUGEINT AS weight FROM keyed GROUP BY source
), plan AS (
  SELECT source, total, ((sum(total) OVER ())::HUGEINT * weight) // (sum(weight) OVER ())::HUGEINT AS budget FROM totals
), running AS (
  SELECT k.*, budget // total AS epochs, budget % total AS rest,
    sum(n_tokens) OVER (PARTITION BY k.source ORDER BY k.k, k.doc_id) AS upto
  FROM keyed k JOIN plan p ON k.source IS NOT DISTINCT FROM p.source
)
SELECT doc_id, source, n_tokens, (epochs + CASE WHEN upto <= rest THEN 1 ELSE 0 END)::BIGINT AS copies
FROM running WHERE epochs > 0 OR upto <= rest
"""


def op7_repeated_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeated_windows.repeated_spans(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def op8_warc_reader(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The pages, written as WARC files to the shared folder and read back by ranges."""
    folder = f"{shared_folder(spark)}/warc-{uuid.uuid4().hex}"
    warc_reader.write_pages(_table(spark, sf_dir, "pages"), folder)
    return warc_reader.pages_of(warc_reader.read_warc(spark, folder, split_bytes=4 << 20))


OP8_SQL = "SELECT page_id, url, html FROM pages"


def op9_chat_snapshots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_snapshots.collapse(_table(spark, sf_dir, "conversations"))


OP9_SQL = """
WITH whole AS (
  SELECT conv_id, list(struct_pack(r := role, t := text) ORDER BY turn, role, md5(text)) AS turns FROM conversations GROUP BY conv_id
), kept AS (
  SELECT conv_id FROM whole a WHERE NOT EXISTS (
    SELECT 1 FROM whole b WHERE b.conv_id <> a.conv_id AND len(b.turns) >= len(a.turns) AND list_slice(b.turns, 1, len(a.turns)) = a.turns
      AND (len(b.turns) > len(a.turns) OR b.conv_id < a.conv_id))
)
SELECT conv_id, count(*)::INTEGER AS n_turns,
  string_agg('<|' || role || '|>' || chr(10) || replace(text, '<|', '< |') || chr(10) || '<|end|>' || chr(10), '' ORDER BY turn, role, md5(text)) AS chat
FROM conversations WHERE conv_id IN (SELECT conv_id FROM kept) GROUP BY conv_id
"""


def op10_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_rules.detections(_table(spark, sf_dir, "documents").select("doc_id", "text"))


def queries() -> dict[str, Query]:
    return {f.__name__: f for f in (op1_quality_neighbours, op2_audio_features, op3_line_frequency, op4_golay_simhash, op5_lexicon_bpe, op6_source_mixing, op7_repeated_windows, op8_warc_reader, op9_chat_snapshots, op10_license_rules)}


def oracle_sql() -> dict[str, str]:
    return {"op3_line_frequency": OP3_SQL, "op6_source_mixing": OP6_SQL, "op8_warc_reader": OP8_SQL, "op9_chat_snapshots": OP9_SQL}
