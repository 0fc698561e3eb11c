"""Language identification as multilingual mixture inference.

Each language is a distribution over hashed byte trigrams (ASCII letters folded, white space as one kind
of byte), learned by counting. A text is explained as a mixture of languages: expectation-maximisation
estimates its proportions from the trigrams' likelihoods, the languages are ordered by them, and the
number of languages is the one with the best penalised likelihood. The prediction is the language with
the largest share; its score is that share times the damped posterior of the best single language group.

The model is fitted on at most about ``rows_per_language`` labelled rows of each language (chosen by a
hash of the id); it has ``languages x BUCKETS`` numbers, whatever the size of the corpus.

Cases: null texts and texts without a letter give ``und`` and 0, as do all texts where no row is labelled.
A text shorter than a trigram is padded with spaces. Equal texts give equal predictions. Between languages
that fit equally well the one that comes first by name wins. Extra columns
pass through `identify`, which replaces those of its own names. An empty table gives an empty result.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from fusekit.llm.blocks import map_chunks
from fusekit.session import table

BUCKETS = 1 << 15
ROUNDS = 12
MOST_LANGUAGES = 4
#: Successive trigrams overlap: that many carry about as much evidence as one independent observation.
OVERLAP = 3.0
LEAST_SHARE = 0.02
ROWS_PER_LANGUAGE = 4000
_FOLD = bytes(32 if b in (9, 10, 11, 12, 13) else b + 32 if 65 <= b <= 90 else b for b in range(256))


@dataclass(frozen=True)
class Model:
    languages: tuple[str, ...]
    likelihood: np.ndarray  # (BUCKETS, languages), each column sums to 1


def trigrams(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Of several texts: where each one's entries begin, their buckets, and how often each occurs."""
    raw = [f" {t or ''} ".encode().translate(_FOLD) for t in texts]
    first, buckets, counts = [0], [], []
    for r in raw:
        b = np.frombuffer(r, dtype=np.uint8).astype(np.uint32)
        code = (b[:-2] << np.uint32(16)) | (b[1:-1] << np.uint32(8)) | b[2:]
        n = np.bincount((code * np.uint32(2654435761)) >> np.uint32(17), minlength=1)
        at = np.flatnonzero(n)
        buckets.append(at)
        counts.append(n[at])
        first.append(first[-1] + len(at))
    return np.array(first), np.concatenate(buckets) if buckets else np.zeros(0, np.int64), np.concatenate(counts) if counts else np.zeros(0, np.int64)


def fit(labelled: DataFrame, text_column: str = "text", label_column: str = "lang", id_column: str = "doc_id", rows_per_language: int = ROWS_PER_LANGUAGE) -> Model:
    """Trigram counts of each language. Labels are counted without reading texts, to set the sampling rates."""
    labelled = labelled.filter(F.col(label_column).isNotNull())
    rates = {r[0]: min(1.0, rows_per_language / r[1]) for r in labelled.groupBy(label_column).count().collect()}  # a row a language
    if not rates:
        return Model((), np.zeros((BUCKETS, 0)))
    draw = F.pmod(F.xxhash64(F.col(id_column).cast("string")), F.lit(1 << 20))
    rate = F.create_map(*[x for k, v in sorted(rates.items()) for x in (F.lit(k), F.lit(int(v * (1 << 20))))])
    sample = labelled.filter(draw < rate[F.col(label_column)]).select(F.col(label_column).alias("label"), F.col(text_column).alias("text"))

    def run(batches):
        total: dict[str, np.ndarray] = {}
        for batch in batches:
            texts, labels = batch.column("text").to_pylist(), batch.column("label").to_pylist()
            first, buckets, counts = trigrams(texts)
            for label, a, b in zip(labels, first[:-1].tolist(), first[1:].tolist()):
                total.setdefault(label, np.zeros(BUCKETS, np.int64))[buckets[a:b]] += counts[a:b]
        for label, n in total.items():
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_arrays([pa.array([label] * len(at)), pa.array(at), pa.array(n[at])], names=["label", "bucket", "n"])

    counted = sample.mapInArrow(run, "label string, bucket long, n long").groupBy("label", "bucket").agg(F.sum("n").alias("n"))
    names = tuple(sorted(rates))
    place, got = {k: i for i, k in enumerate(names)}, np.full((BUCKETS, len(names)), 0.05)
    for r in counted.toArrow().to_pylist():  # languages x BUCKETS rows at most
        got[r["bucket"], place[r["label"]]] += r["n"]
    return Model(names, got / got.sum(axis=0))


def _mixture(like: np.ndarray, counts: np.ndarray, first: np.ndarray, share: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """Proportions by expectation-maximisation for texts with entries ``first``, and their log likelihood."""
    size = np.diff(first)
    total = np.add.reduceat(counts, first[:-1]).astype(np.float64)
    for step in range(rounds + 1):
        joint = like * np.repeat(share, size, axis=0)
        evidence = joint.sum(axis=1)
        if step == rounds:
            return share, np.add.reduceat(counts * np.log(np.maximum(evidence, 1e-300)), first[:-1])
        joint *= (counts / np.maximum(evidence, 1e-300))[:, None]
        share = np.add.reduceat(joint, first[:-1], axis=0) / total[:, None]
    raise AssertionError


def _take(first: np.ndarray, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Entries of the texts ``who``, and where each of these texts begins among them."""
    size = np.diff(first)[who]
    begin = np.concatenate([[0], np.cumsum(size)])
    return np.arange(begin[-1]) - np.repeat(begin[:-1], size) + np.repeat(first[:-1][who], size), begin


def shares(model: Model, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Of each text: the selected languages' proportions, and the posterior of each single language."""
    n, many = len(texts), len(model.languages)
    first, buckets, counts = trigrams(texts)
    like, counts = model.likelihood[buckets], counts.astype(np.float64)
    single = np.add.reduceat(np.log(like) * counts[:, None], first[:-1], axis=0)
    damped = (single - single.max(axis=1, keepdims=True)) / OVERLAP
    posterior = np.exp(damped) / np.exp(damped).sum(axis=1, keepdims=True)
    out = np.zeros((n, many))
    out[np.arange(n), single.argmax(axis=1)] = 1
    if many < 2:
        return out, posterior
    full, _ = _mixture(like, counts, first, np.full((n, many), 1 / many), ROUNDS)
    order = np.argsort(-full, axis=1, kind="stable")
    total = np.add.reduceat(counts, first[:-1])
    best = single.max(axis=1) / OVERLAP
    for size in range(2, min(many, MOST_LANGUAGES) + 1):
        # a further language may only help where the mixture gave it something
        who = np.flatnonzero(full[np.arange(n), order[:, size - 1]] > LEAST_SHARE)
        if not len(who):
            break
        at, begin = _take(first, who)
        start = np.zeros((len(who), many))
        np.put_along_axis(start, order[who, :size], np.take_along_axis(full[who], order[who, :size], axis=1), axis=1)
        got, loglik = _mixture(like[at], counts[at], begin, start / start.sum(axis=1, keepdims=True), ROUNDS)
        value = loglik / OVERLAP - (size - 1) * np.log(np.maximum(total[who] / OVERLAP, 2))
        better = value > best[who]
        best[who[better]], out[who[better]] = value[better], got[better]
    return out, posterior


def has_letter(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def identify(docs: DataFrame, model: Model, text_column: str = "text") -> DataFrame:
    """The rows with ``lang_pred``, ``score``, and the mixture as the arrays ``langs`` and ``shares``."""
    own = ["lang_pred", "score", "langs", "shares"]
    kept = [c for c in docs.columns if c not in own]

    def each(batch: pa.RecordBatch) -> pa.RecordBatch:
        texts = batch.column(text_column).to_pylist()
        rows = [("und", 0.0, [], [])] * len(texts)
        usable = [i for i, t in enumerate(texts) if has_letter(t)] if model.languages else []
        if usable:
            mixed, posterior = shares(model, [texts[i] for i in usable])
            for i, p, q in zip(usable, mixed, posterior):
                by = [j for j in np.argsort(-p, kind="stable").tolist() if p[j] > 0]
                # among the selected languages the evidence can't part them better than their posterior against the rest
                score = float(p[by[0]] * min(1.0, q[by].sum()))
                rows[i] = (model.languages[by[0]], score, [model.languages[j] for j in by], [float(p[j]) for j in by])
        kinds = [pa.string(), pa.float64(), pa.list_(pa.string()), pa.list_(pa.float64())]
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), *(pa.array(list(c), k) for c, k in zip(zip(*rows), kinds))], names=[*kept, *own])

    added = T.StructType.fromDDL("lang_pred string, score double, langs array<string>, shares array<double>")
    return map_chunks(docs.select(*kept), each, T.StructType([*(docs.schema[c] for c in kept), *added]), text_column, limit=2 << 20)


def held_out(id_column: str = "doc_id"):
    return F.crc32(F.col(id_column).cast("string")) % 5 == 0


def op6_langid(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    model = fit(docs.filter(~F.coalesce(held_out(), F.lit(True))))
    out = identify(docs.select("doc_id", "text"), model)
    return out.select("doc_id", F.coalesce(held_out(), F.lit(True)).alias("held_out"), "lang_pred", "score", "langs", "shares")


def confident(docs: DataFrame, model: Model, least_score: float = 0.4) -> DataFrame:
    """The rows whose language is recognised with at least that score, in their own columns."""
    names = docs.columns
    plain = docs.select(F.struct(*names).alias("row"), F.col("text").alias("text"))
    return identify(plain, model).filter((F.col("lang_pred") != "und") & (F.col("score") >= least_score)).select("row.*")
