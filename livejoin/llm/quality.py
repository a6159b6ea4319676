"""Quality classifier from weak labels.

Overlapping heuristic labellers each vote good, bad or nothing on every document. Their accuracies are estimated without hand labels: expectation-maximisation fits, for the two classes, how often each labeller votes what, from the counts of all vote patterns in the corpus (3 to the power of the labellers at most, whatever its size). The posterior of a document's pattern is its weak label. A linear scorer over hashed word features, which sees what no single labeller sees, is fitted to the weak labels of a bounded sample (`sample_rows`, those of least hash) and judges all documents.
"""

from __future__ import annotations

import operator
from collections.abc import Iterator
from zlib import crc32

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from livejoin.llm.common import table

LABELLERS = ("symbols", "capitals", "repeats", "sentences", "common_words", "bars", "word_length", "shouts", "symbol_ends", "variety")
SYMBOLS = b"#$%&*|~^<>{}\\=+@"
UPPER, LOWER = bytes(range(65, 91)), bytes(range(97, 123))
COMMON = frozenset(b"the of and to a in is that for it as was with be by on not he this are at from or have an la de que el en y los se del las por un para con no una su al et le les des est dans qui pour du sur au der die und das ist von zu den mit dem nicht ein eine im auf".split())
#: Documents of fewer words get no vote from labellers that look at shares of words.
FEW = 8
DIMENSIONS = 1 << 12
KEPT_WORDS = 200_000
FALSE_ALARMS = 0.02
#: The fewer words there are, the less the scorer's word features say.
SHRINK = 3.0


def votes(raw: bytes) -> str:
    """One sign for each labeller: + good, - bad, 0 no vote."""
    words = raw.lower().split()
    n = len(words)
    if not n:
        return "0" * len(LABELLERS)
    without = lambda chars: len(raw) - len(raw.translate(None, chars))
    pick = lambda bad, good: "-" if bad else "+" if good else "0"
    symbols, upper, lower = without(SYMBOLS) / len(raw), without(UPPER), without(LOWER)
    capitals = upper / max(1, upper + lower)
    repeated = sum(map(operator.eq, words, words[1:])) / n
    ends, common = raw.count(b".") / n, sum(map(COMMON.__contains__, words)) / n
    length, enough, distinct = (len(raw) - n) / n, n >= FEW, len(set(words))
    marked = sum(w[-1] in SYMBOLS for w in words) / n
    return "".join(
        (
            pick(symbols > 0.04, symbols < 0.01),
            pick(capitals > 0.5, capitals < 0.2),
            pick(enough and repeated > 0.25, enough and repeated < 0.1),
            pick(enough and n >= 40 and ends < 0.01, enough and 0.02 < ends < 0.5),
            pick(n >= 40 and common < 0.03, enough and common > 0.12),
            pick(enough and raw.count(b"|") / n > 0.2, enough and b"|" not in raw),
            pick(length > 14, enough and 2 < length < 10),
            pick(enough and raw.count(b"!!") / n > 0.2, enough and b"!!" not in raw),
            pick(enough and marked > 0.2, enough and marked < 0.05),
            pick(enough and distinct < 1.5 * n**0.5, enough and distinct > 3 * n**0.5),
        )
    )


def estimate(patterns: list[str], counts: list[int], rounds: int = 60) -> tuple[dict[str, float], dict[str, float]]:
    """Posterior of good for each vote pattern, and each labeller's estimated accuracy where it votes. Starts from the number of bad votes; not voting says nothing. A labeller calls a good document bad in at most FALSE_ALARMS of its votes; without that bound the fit may take the commonest kind of junk for the whole second class."""
    seen = np.array([[{"+": 0, "-": 1, "0": 2}[c] for c in p] for p in patterns]).reshape(len(patterns), -1)
    weight = np.array(counts, float)
    good = np.choose(np.minimum((seen == 1).sum(axis=1), 2), [0.95, 0.5, 0.05])
    onehot = np.eye(3)[seen][:, :, :2]
    for _ in range(rounds):
        says = []
        for share in (good, 1 - good):
            table_ = np.einsum("p,pjv->jv", weight * share, onehot) + 1.0
            says.append(table_ / table_.sum(axis=1, keepdims=True))
        alarm = np.minimum(says[0][:, 1], FALSE_ALARMS)
        says[0] = np.stack([1 - alarm, alarm], axis=1)
        prior = np.clip((weight * good).sum() / weight.sum(), 0.01, 0.99)
        ratio = np.log(prior) - np.log(1 - prior) + np.einsum("pjv,jv->p", onehot, np.log(says[0]) - np.log(says[1]))
        good = 1 / (1 + np.exp(-np.clip(ratio, -40, 40)))
    right = (prior * says[0][:, 0] + (1 - prior) * says[1][:, 1]) / (prior * (says[0][:, 0] + says[0][:, 1]) + (1 - prior) * (says[1][:, 0] + says[1][:, 1]))
    return dict(zip(patterns, good.tolist(), strict=True)), dict(zip(LABELLERS, right.tolist()))


def _shape(word: bytes) -> bytes:
    kinds = "".join("A" if 65 <= c <= 90 else "a" if 97 <= c <= 122 or c > 127 else "0" if 48 <= c <= 57 else chr(c) for c in word)
    return "".join(c for k, c in enumerate(kinds) if k == 0 or kinds[k - 1] != c).encode()[:12]


def word_features(word: bytes) -> tuple[int, ...]:
    """Hashed features of a word: itself, its shape, its end and its length."""
    parts = (b"w" + word.lower()[:40], b"s" + _shape(word[:40]), b"e" + word[-3:].lower(), b"l%d" % min(len(word), 20))
    return tuple(crc32(x) % DIMENSIONS for x in parts)


def document_features(raw: bytes) -> np.ndarray:
    """Mean of the features of a text's words, with the share of words that repeat the one before."""
    words, total = raw.split(), np.zeros(DIMENSIONS)
    for w in words:
        for k in word_features(w):
            total[k] += 1
    again = crc32(b"again") % DIMENSIONS
    total[again] += 4 * sum(map(operator.eq, words, words[1:]))
    return total / max(1, len(words))


def fit(features: np.ndarray, target: np.ndarray, rounds: int = 400, rate: float = 4.0, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Logistic regression on soft targets, both classes weighing alike."""
    weights, bias = np.zeros(features.shape[1], features.dtype), 0.0
    share = np.clip(target.mean(), 0.02, 0.98)
    each = np.where(target > 0.5, 0.5 / share, 0.5 / (1 - share)) / len(target)
    for _ in range(rounds):
        error = ((1 / (1 + np.exp(-(features @ weights + bias))) - target) * each).astype(features.dtype)
        weights -= rate * (features.T @ error + decay * weights)
        bias -= rate * error.sum()
    return weights, bias


def classify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", sample_rows: int = 2000, threshold: float = 0.3) -> DataFrame:
    """All columns of docs with weak_label double, quality double and kept boolean: quality is the scorer's chance of good, kept whether it reaches the threshold. A column of docs with such a name is replaced.

    A null, empty or blank text has quality 0 and isn't kept. Null ids are kept as they are; repeated rows are repeated and judged alike; an empty table gives an empty result. sample_rows bounds what the scorer is fitted on; the vote patterns are counted over all documents.
    """
    text = F.coalesce(F.col(text_col).cast("binary"), F.lit(b""))

    def vote(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([votes(x.as_py()) for x in batch.column(0)], pa.string())], names=["votes"])

    counted = docs.select(text.alias("text")).mapInArrow(vote, "votes string").groupBy("votes").count().collect()  # 3^10 rows at most
    if not counted:
        return docs.withColumns({"weak_label": F.lit(0.0), "quality": F.lit(0.0), "kept": F.lit(False)})
    posterior, _ = estimate([r.votes for r in counted], [r["count"] for r in counted])

    def featured(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                raw = batch.column(0)[k].as_py()
                yield pa.RecordBatch.from_arrays([pa.array([posterior[votes(raw)]]), pa.array([document_features(raw).astype(np.float32).tobytes()], pa.binary())], names=["target", "features"])

    # The sample: texts of least hash, each once, so copies weigh nothing. Only hashes are sorted, the texts stay where they are.
    order = F.xxhash64(text)
    last = docs.select(order.alias("order")).distinct().orderBy("order").limit(sample_rows).agg(F.max("order")).first()[0]
    chosen = docs.select(text.alias("text"), order.alias("order")).where(F.col("order") <= last).groupBy("order").agg(F.first("text").alias("text"))
    rows = chosen.select("text").mapInArrow(featured, "target double, features binary").collect()  # sample_rows rows of 16 KiB
    rows.sort(key=lambda r: bytes(r.features))  # sums of floats depend on their order
    weights, bias = fit(np.stack([np.frombuffer(r.features, np.float32) for r in rows]), np.array([r.target for r in rows]))
    again = float(weights[crc32(b"again") % DIMENSIONS]) * 4

    @F.pandas_udf("weak_label double, quality double")
    def judge(texts):
        import pandas as pd

        known: dict[bytes, float] = {}
        weak, quality = [], []
        for raw in texts:
            words = raw.split()
            if not words:
                weak.append(0.0)
                quality.append(0.0)
                continue
            total = 0.0
            for w in words:
                if (score := known.get(w)) is None:
                    if len(known) >= KEPT_WORDS:
                        known.clear()
                    score = known[w] = float(sum(weights[k] for k in word_features(w)))
                total += score
            total = (total + again * sum(map(operator.eq, words, words[1:]))) / len(words) + bias
            total *= len(words) / (len(words) + SHRINK)
            weak.append(posterior[votes(raw)])
            quality.append(float(1 / (1 + np.exp(-np.clip(total, -40, 40)))))
        return pd.DataFrame({"weak_label": weak, "quality": quality})

    judged = docs.withColumn("weak_label", judge(text))
    return judged.withColumns({"quality": F.col("weak_label.quality"), "weak_label": F.col("weak_label.weak_label")}).withColumn("kept", F.col("quality") >= threshold)


def op10_weak_label_quality(spark, sf_dir: str) -> DataFrame:
    return classify(table(spark, sf_dir, "documents")).select("doc_id", F.round("weak_label", 6).alias("weak_label"), F.round("quality", 6).alias("quality"), "kept")
