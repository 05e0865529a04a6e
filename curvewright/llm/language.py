"""Language identification as inference of a multilingual mixture.

A language is a distribution over hashed letter trigrams, learned from labelled texts. A document is taken as a
mixture of languages: expectation-maximisation estimates the proportions that make its trigrams most likely.
Which languages it has is a choice of model: the sets made of its strongest one, two, three ... languages
are fitted in turn, and the best likelihood after a penalty for each further language decides. The prediction is
the language of the largest proportion in the chosen set, and that proportion is its score.

Learning uses at most about ``sample_docs`` labelled texts of each language, picked by a hash of their key, and all of
a language that has fewer; everything else covers whole texts of all documents. The tables that go to the executors have ``languages * SLOTS`` numbers.

Defined results: a text that is null or has no letter is ``und`` with score 0, as is every text where there is
nothing to learn from; repeated rows are predicted row by row.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from curvewright.llm.columns import fold, narrowed
from curvewright.session import ship

SLOTS = 1 << 15
SAMPLE_DOCS = 20_000
UNKNOWN = "und"


@lru_cache(maxsize=1)
def letters() -> np.ndarray:
    """Which code points are letters."""
    return np.array([chr(c).isalpha() for c in range(0x110000)])


def trigram_slots(text: str) -> np.ndarray:
    """Slots of the text's letter trigrams; every run of other characters is one gap, as are both ends."""
    low = text.lower()
    try:
        points = np.frombuffer(low.encode("latin-1"), np.uint8).astype(np.uint32)
    except UnicodeEncodeError:
        points = np.frombuffer(low.encode("utf-32-le", "surrogatepass"), "<u4")
    is_letter = letters()[points]
    if not is_letter.any():
        return np.zeros(0, np.int64)
    points = np.concatenate([[0], np.where(is_letter, points, 0), [0]]).astype(np.uint64)
    points = points[np.concatenate([[True], (points[1:] != 0) | (points[:-1] != 0)])]
    a, b, c = points[:-2], points[1:-1], points[2:]
    mixed = (a * np.uint64(0x9E3779B97F4A7C15) + b * np.uint64(0xC2B2AE3D27D4EB4F) + c * np.uint64(0x165667B19E3779F9)) * np.uint64(0xD6E8FEB86659FD93)
    return (mixed >> np.uint64(49)).astype(np.int64)


def learn(docs: DataFrame, learns, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", sample_docs: int = SAMPLE_DOCS) -> tuple[list[str], np.ndarray]:
    """Languages and their log-probabilities (slot by language) from labelled texts whose key passes ``learns``."""
    ship(docs.sparkSession)
    rows = docs.select(docs[id_col].alias("doc_id"), docs[text_col].alias("text"), docs[lang_col].cast("string").alias("lang")).where(F.col("lang").isNotNull())
    rows = rows.where(learns(F.col("doc_id")))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    large = {lang: n for lang, n in sizes.items() if n > sample_docs}
    if large:
        rates = F.create_map(*(F.lit(x) for lang, n in large.items() for x in (lang, int((1 << 30) * sample_docs / n))))
        rows = rows.where(F.pmod(F.xxhash64("doc_id", F.lit("sample")), F.lit(1 << 30)) < F.coalesce(rates[F.col("lang")], F.lit(1 << 30)))

    def count(batches):
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for text, lang in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                sums.setdefault(lang, np.zeros(SLOTS, np.int64))
                sums[lang] += np.bincount(trigram_slots(text or ""), minlength=SLOTS)
        for lang, total in sums.items():
            slot = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * (len(slot) + 1)), pa.array([-1, *slot], pa.int32()), pa.array([0, *total[slot]], pa.int64())], ["lang", "slot", "n"])

    counts = rows.select("text", "lang").mapInArrow(count, "lang string, slot int, n bigint").groupBy("lang", "slot").agg(F.sum("n").alias("n")).collect()
    names = sorted({r.lang for r in counts})
    table = np.full((SLOTS, len(names)), 0.5)
    for r in counts:
        if r.slot >= 0:
            table[r.slot, names.index(r.lang)] += r.n
    return names, np.log(table / table.sum(axis=0))


def proportions(logs: np.ndarray, counts: np.ndarray, rounds: int = 12) -> tuple[np.ndarray, float]:
    """Proportions of the columns' languages in a document, and its log-likelihood under them."""
    n = counts.sum()
    if logs.shape[1] == 1:
        return np.ones(1), float(counts @ logs[:, 0])
    top = logs.max(axis=1)
    like = np.exp(logs - top[:, None])
    share = np.full(like.shape[1], 1 / like.shape[1])
    for _ in range(rounds):
        weight = counts / (like @ share)
        now = share * (weight @ like) / n
        if np.abs(now - share).max() < 1e-4:
            share = now
            break
        share = now
    return share, float(counts @ (np.log(like @ share) + top))


def mixture(table: np.ndarray, slots: np.ndarray, least: float, penalty: float) -> tuple[np.ndarray, np.ndarray]:
    """The chosen languages, strongest first, and their proportions."""
    tally = np.bincount(slots, minlength=SLOTS)
    held = np.flatnonzero(tally)
    counts, logs = tally[held].astype(float), table[held]
    share, _ = proportions(logs, counts)
    ranked = np.argsort(-share, kind="stable")
    ranked = ranked[: max(1, int((share[ranked] >= least).sum()))]
    best = None
    for k in range(1, len(ranked) + 1):
        some, fit = proportions(logs[:, ranked[:k]], counts)
        value = fit - penalty * (k - 1) * np.log(counts.sum() + 1)
        if best is None or value > best[0]:
            best = (value, ranked[:k], some)
    order = np.argsort(-best[2], kind="stable")
    return best[1][order], best[2][order]


def identify(
    docs: DataFrame, model: tuple[list[str], np.ndarray], id_col: str = "doc_id", text_col: str = "text", least: float = 0.1, penalty: float = 5.0,
) -> DataFrame:
    """``doc_id``, ``lang_pred``, ``score`` and ``languages`` (names of the chosen set, strongest first) of every row."""
    spark = docs.sparkSession
    ship(spark)
    rows = narrowed(docs, id_col, text_col)
    key = rows.schema["doc_id"].dataType.simpleString()
    held = spark.sparkContext.broadcast((model[0], model[1].astype(np.float32)))

    def work(batches):
        names, table = held.value
        for batch in batches:
            pred, score, sets = [], [], []
            for text in batch.column(1).to_pylist():
                slots = trigram_slots(text) if text and names else ()
                if len(slots):
                    which, share = mixture(table, slots, least, penalty)
                    pred.append(names[which[0]])
                    score.append(float(min(1.0, max(0.0, share[0]))))
                    sets.append([names[w] for w in which])
                else:
                    pred.append(UNKNOWN)
                    score.append(0.0)
                    sets.append([])
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(sets, pa.list_(pa.string()))], ["doc_id", "lang_pred", "score", "languages"])

    return rows.mapInArrow(work, f"doc_id {key}, lang_pred string, score double, languages array<string>")


def op6_language_id(spark, sf_dir):
    """Predicted language of every document; one fold of four is held out of learning."""
    from curvewright.session import load

    docs = load(spark, sf_dir, "documents", "doc_id", "text", "lang")
    found = identify(docs, learn(docs, lambda key: fold(key, 4) != 2))
    return found.select("doc_id", F.coalesce(fold(F.col("doc_id"), 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score", "languages")
