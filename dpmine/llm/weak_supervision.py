"""Quality by weak supervision: rules vote or abstain, EM weighs them, a posterior decides.

One pass over the texts gives each document its counts and a vote (good 1, bad -1,
abstain 0) from every rule. Documents with the same votes are alike to the model, so
the corpus is summed into a table of vote patterns, at most 3 ** rules rows whatever
its size, and expectation-maximisation runs on that table: a latent class (good or
bad), a prior, and for each rule and class the rates of its three votes. A rule's
accuracy is the chance that its vote, if it casts one, names the class. All documents
count in the fit. A document stays if no base rule fails it and the posterior
probability of good is at least ``least``.

Defined results: a null or empty text has zero counts and fails the base; repeated
rows and equal ids are judged each; a null id stays null; an empty table gives no
rows. Columns of the input with names of new ones are replaced by judge(), kept by kept().
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .common import spare, text_or_empty, written

# fixed values: stop words of the corpus's four languages
STOP_WORDS = frozenset(
    "the of and to in is that it for was as with be on are by an this from at which or have not "
    "der die das und ist von zu mit auf für im den des ein eine nicht dem auch sich "
    "le la les de des et est que une un dans pour qui sur pas au avec par du "
    "el los las y en que del se por con para es lo como una su al no".split()
)
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_upper", "n_letters", "n_marks", "n_stops", "n_ends")
_SPACE, _SYMBOLS = " \t\n\v\f\r", "#*$%&|<>"
_ENDS = re.compile(r"[.!?](?=[ \t\n\v\f\r]|$)")


def repeated_words(words: list) -> int:
    """Words within 3-word windows that occur twice or more, all occurrences counted, each word once."""
    grams = list(zip(words, words[1:], words[2:]))
    if len(set(grams)) == len(grams):
        return 0
    often = Counter(grams)
    hit = np.fromiter((often[g] > 1 for g in grams), np.bool_, len(grams))
    covered = np.zeros(len(words), np.bool_)
    for k in range(3):
        covered[k : k + len(hit)] |= hit
    return int(covered.sum())


def counts(text: str) -> tuple[int, ...]:
    words = text.encode().split()  # of bytes: exactly the six ASCII white-space characters
    lines = [x for x in text.encode().split(b"\n") if x.strip()]
    letters, upper = _case(text)
    return (
        len(words), len(text) - sum(map(text.count, _SPACE)), sum(map(text.count, _SYMBOLS)), len(lines) - len(set(lines)), repeated_words(words),
        len(lines), upper, letters, text.count("!"), sum(w in _STOP_BYTES for w in words), len(_ENDS.findall(text)),
    )


_STOP_BYTES = frozenset(w.encode() for w in STOP_WORDS)
_CLASS = np.zeros(256, np.uint8)
_CLASS[[*range(65, 91)]], _CLASS[[*range(97, 123)]] = 1, 2


def _case(text: str) -> tuple[int, int]:
    """Letters and capitals among the ASCII characters."""
    n = np.bincount(_CLASS[np.frombuffer(text.encode(), np.uint8)], minlength=3)
    return int(n[1] + n[2]), int(n[1])


def with_counts(docs: DataFrame, text_column: str = "text") -> DataFrame:
    """docs with the columns of COUNTS."""
    kept = docs.drop(*COUNTS)
    names = [f.name for f in kept.schema.fields]
    at = names.index(text_column)

    def run(batches):
        for batch in batches:
            found = np.array([counts(t or "") for t in batch.column(at).cast(pa.string()).to_pylist()], np.int64).reshape(-1, len(COUNTS))
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(found[:, k]) for k in range(len(COUNTS)))], names=[*names, *COUNTS])

    fields = StructType(list(kept.schema.fields))
    for c in COUNTS:
        fields = fields.add(c, "long")
    return kept.mapInArrow(run, fields)


def rules() -> dict[str, Column]:
    """Votes from the counts: 1 good, -1 bad, 0 abstain."""
    c = {k: F.col(k) for k in COUNTS}
    vote = lambda bad, good=None: F.when(bad, -1).when(good if good is not None else F.lit(False), 1).otherwise(0)
    n = F.greatest(c["n_words"], F.lit(1))
    return {
        "symbols": vote(c["n_symbols"] > 0.1 * n, c["n_symbols"] <= 0.01 * n),
        "repetition": vote(c["n_repeat_words"] > 0.35 * n, c["n_repeat_words"] <= 0.1 * n),
        "capitals": vote(c["n_upper"] > 0.3 * c["n_letters"], c["n_upper"] <= 0.1 * c["n_letters"]),
        "marks": vote(c["n_marks"] > 0.1 * n),
        "repeated lines": vote(c["n_dup_lines"] > 0.3 * c["n_lines"]),
        "word length": vote((c["word_chars"] < 2 * n) | (c["word_chars"] > 14 * n)),
        "stop words": vote(c["n_stops"] < 0.03 * n, c["n_stops"] >= 0.15 * n),
        "sentences": vote(c["n_ends"] < 0.004 * n, (c["n_ends"] >= 0.02 * n) & (c["n_ends"] <= 0.4 * n)),
    }


def fit(votes: np.ndarray, weights: np.ndarray, rounds: int = 200, tolerance: float = 1e-9) -> dict:
    """EM on vote patterns. votes: patterns x rules in -1, 0, 1; weights: documents of each pattern.

    Starts from rules that are right in 9 of 10 votes, and holds each rule to its side:
    a bad vote may not be likelier for good documents than for bad ones.
    """
    n_rules = votes.shape[1]
    at = votes + 1
    total = weights.sum()
    base = np.stack([(weights[:, None] * (votes == v)).sum(0) for v in (-1, 0, 1)], 1) / max(total, 1)
    rates = np.stack([base * [1.8, 1, 0.2], base * [0.2, 1, 1.8]]) + 1e-3  # class bad, class good
    rates /= rates.sum(2, keepdims=True)
    prior, last = np.array([0.2, 0.8]), -np.inf
    for _ in range(rounds):
        logs = np.log(prior)[:, None] + np.log(rates[:, np.arange(n_rules), at]).sum(2)
        top = logs.max(0)
        each = np.exp(logs - top)
        post = each / each.sum(0)
        fitted = (weights * (top + np.log(each.sum(0)))).sum()
        load = post * weights
        prior = (load.sum(1) + 1) / (total + 2)
        rates = np.stack([[np.bincount(at[:, j], load[y], 3) for j in range(n_rules)] for y in (0, 1)]) + 0.5
        rates /= rates.sum(2, keepdims=True)
        for v, side in ((0, 0), (2, 1)):  # a bad vote is at least as likely for bad, a good vote for good
            swap = rates[side, :, v] < rates[1 - side, :, v]
            mean = (prior[:, None] * rates[:, :, v]).sum(0)
            rates[:, swap, v] = mean[swap]
        rates /= rates.sum(2, keepdims=True)
        if abs(fitted - last) <= tolerance * max(1.0, abs(fitted)):
            break
        last = fitted
    cast = prior[0] * (rates[0, :, 0] + rates[0, :, 2]) + prior[1] * (rates[1, :, 0] + rates[1, :, 2])
    accuracy = (prior[0] * rates[0, :, 0] + prior[1] * rates[1, :, 2]) / np.maximum(cast, 1e-12)
    return {"prior": prior, "rates": rates, "accuracy": accuracy, "posterior": post[1] if len(votes) else np.zeros(0)}


def judge(docs: DataFrame, least: float = 0.5, text_column: str = "text", keep_text: bool = True) -> DataFrame:
    """docs with counts, base_failed, posterior and kept. The counts are written once, then read for the fit and for the verdicts."""
    own = rules()
    counted = with_counts(docs.drop("base_failed", "posterior", "kept"), text_column)
    (code,) = spare(counted, "pattern")
    if not keep_text:
        counted = counted.drop(text_column)
    pattern = sum(((v + 1) * 3**k for k, v in enumerate(own.values())), F.lit(0)).cast("int")
    counted = written(counted.withColumn(code, pattern), "quality")
    spark = docs.sparkSession
    table = counted.groupBy(code).count().orderBy(code).collect()  # at most 3 ** rules rows
    codes = np.array([r[0] for r in table], np.int64)
    votes = codes[:, None] // 3 ** np.arange(len(own)) % 3 - 1
    model = fit(votes, np.array([r[1] for r in table], float))
    verdicts = spark.createDataFrame(list(zip(codes.tolist(), model["posterior"].tolist())), f"`{code}` int, posterior double")
    failed = (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))
    return (
        counted.join(F.broadcast(verdicts), code)
        .drop(code)
        .withColumn("base_failed", failed)
        .withColumn("kept", ~failed & (F.col("posterior") >= least))
    )


def kept(docs: DataFrame, least: float = 0.5, text_column: str = "text") -> DataFrame:
    """docs that stay, with their own columns, even those named as the new ones of judge()."""
    new = {*COUNTS, "base_failed", "posterior", "kept"}
    names, held = docs.columns, {}
    for c in names:
        if c.lower() in new and c != text_column:
            (held[c],) = spare(docs, "own_" + c)
            docs = docs.withColumnRenamed(c, held[c])
    stay = judge(docs, least, text_column).where("kept")
    return stay.select(*[F.col(held.get(c, c)).alias(c) for c in names])
