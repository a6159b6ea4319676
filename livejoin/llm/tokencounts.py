"""Delta-maintained rollups of token counts.

Documents are counted in the tokens of a byte-pair vocabulary, the tokenizer version naming the vocabulary. Totals by source, language and tokenizer version are additive, so a batch of changes is folded into signed sums and appended; no total is rewritten. An insert adds one document and its tokens, a delete takes them away, a revised count (a new text or another tokenizer version) is the old row taken away and the new one added.

Each batch has an id and a folder of its own; it counts as committed once Spark has marked the folder as complete. Committing an id again changes nothing, and a batch that broke off is written anew, so a job may be repeated after any failure.
"""

from __future__ import annotations

import uuid

from livejoin import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from livejoin.llm.bpe import encoding
from livejoin.llm.common import shared_dir, table, written

KEYS = ("source", "lang", "tokenizer_version")
#: Tokenizer versions and their vocabularies: the first, and what it is replaced by.
VERSIONS = ("byte_bpe_50k", "byte_bpe_multi_50k")


def token_count(path: str):
    """A function of a text column: how many tokens of the vocabulary file at path (which every executor has) its whole text has. Strings of special tokens are ordinary text; none in a null or empty text."""

    @F.pandas_udf("long")
    def count(texts):
        import pandas as pd

        encoder = encoding(path, ())
        return pd.Series([len(encoder.encode_ordinary(x)) if x else 0 for x in texts], dtype="int64")

    return count


def counted(docs: DataFrame, version: str, path: str | None = None, text_col: str = "text") -> DataFrame:
    """(source, lang, tokenizer_version, n_tokens) of each row of docs. Null sources and languages are kept, repeated rows are repeated, other columns are not read."""
    count = token_count(path or _tokenizer_assets.path(f"{version}.tiktoken"))
    return docs.select("source", "lang", F.lit(version).alias("tokenizer_version"), count(F.col(text_col)).alias("n_tokens"))


def signed(rows: DataFrame, sign: int) -> DataFrame:
    """Rows (source, lang, tokenizer_version, n_tokens) as changes of the given sign. Null keys are a group of their own, a null count is 0."""
    return rows.select(*KEYS, F.lit(sign).cast("long").alias("n_docs"), (F.coalesce("n_tokens", F.lit(0)).cast("long") * sign).alias("n_tokens"))


def revised(before: DataFrame, after: DataFrame) -> DataFrame:
    return signed(before, -1).unionByName(signed(after, 1))


class Rollup:
    """Totals kept as one folder of signed sums for each batch."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _folder(self, batch_id: str):
        if not batch_id or not all(c.isalnum() or c in "-_" for c in batch_id):
            raise ValueError(f"batch id {batch_id!r}: letters, digits, - and _ only")
        return f"{self.path}/batch={batch_id}"

    def committed(self, batch_id: str) -> bool:
        done = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self._folder(batch_id)}/_SUCCESS")
        return done.getFileSystem(self.spark._jsc.hadoopConfiguration()).exists(done)

    def commit(self, batch_id: str, changes: DataFrame) -> bool:
        """Folds signed changes in, once: False if the batch was there already. The sums are combined before the shuffle, so a source with most of the rows is no hot key."""
        if self.committed(batch_id):
            return False
        changes.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens")).coalesce(1).write.mode("overwrite").parquet(self._folder(batch_id))
        return True

    def totals(self) -> DataFrame:
        """Current totals, groups without documents and tokens left out. A folder that isn't marked complete doesn't count."""
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        files = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        names = sorted(x.getPath().getName() for x in files.listStatus(root)) if files.exists(root) else []
        paths = [f"{self.path}/{n}" for n in names if n.startswith("batch=") and self.committed(n.removeprefix("batch="))]
        schema = "source string, lang string, tokenizer_version string, n_docs long, n_tokens long"
        rows = self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)
        sums = rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        return sums.where("n_docs <> 0 OR n_tokens <> 0")


def op7_token_rollups(spark, sf_dir: str) -> DataFrame:
    """All documents come in with one tokenizer version; then a seventh goes, and a fifth of the rest is counted with the next version. The second batch is delivered twice."""
    docs = table(spark, sf_dir, "documents")
    gone, again = F.col("doc_id") % 7 == 3, (F.col("doc_id") % 7 != 3) & (F.col("doc_id") % 5 == 0)
    old, new = VERSIONS
    fate = F.when(gone, "gone").when(again, "again").otherwise("stays")
    first = written(docs.select(fate.alias("fate"), "source", "lang", F.lit(old).alias("tokenizer_version"), token_count(_tokenizer_assets.path(f"{old}.tiktoken"))(F.col("text")).alias("n_tokens")), "token-counts")
    rollup = Rollup(spark, f"{shared_dir(spark)}/livejoin/rollup-{uuid.uuid4().hex}")
    rollup.commit("1", signed(first, 1))
    for _ in range(2):
        rollup.commit("2", signed(first.where("fate = 'gone'"), -1))
    rollup.commit("3", revised(first.where("fate = 'again'"), counted(docs.where(again), new)))
    return rollup.totals()
