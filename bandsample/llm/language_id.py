"""Language identification by multilingual mixture inference.

Training counts character n-grams (lower-cased runs of letters with their borders, lengths 1 to
3, hashed) by language over a sample of labelled documents whose size is a parameter. A
document is then a mixture of languages: every run of letters comes from one of them with the
likelihood of its n-grams. Expectation-maximisation finds the proportions, and the language set
is chosen by penalised likelihood: languages are taken out, smallest share first, while
log-likelihood minus `PENALTY` log(runs) for each language does not fall.

lang_pred is the language of the largest share; score is its share, times the posterior that
it, and not another language alone, made the document when one language is chosen.

Defined cases: null texts and texts without a letter give `und` with score 0; rows with null
lang or null doc_id are never learned from; without any labelled row every document is `und`;
repeated rows get equal results; runs beyond 24 letters are read in parts of 24; an empty table
gives an empty result; other columns are not read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bandsample.llm.common import by_batches, held_out, maybe_broadcast, mix, parquet, tidy

TRAIN_DOCS = 4000
#: Rows of a language that are learned from at least, if it has them.
LEAST_DOCS = 10
BUCKETS = 1 << 15
PENALTY = 4.0
STEPS = 25
RUN = 24
_LETTERS = regex.compile(r"\p{L}[\p{L}\p{M}]{0,%d}" % (RUN - 1))
#: Distinct runs whose likelihoods a task keeps between batches.
MEMORY = 200_000


def letters(text: str) -> list[str]:
    """Runs of letters and their marks, lower-cased, in parts of at most RUN; marks alone are none."""
    return _LETTERS.findall(text.lower())


def run_grams(runs: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(buckets of the n-grams of all runs, the run of each)."""
    joined = "".join(f"\x02{r}\x03" for r in runs)
    code = np.frombuffer(joined.encode("utf-32-le"), np.uint32).astype(np.uint64)
    owner = np.repeat(np.arange(len(runs)), [len(r) + 2 for r in runs])
    one = mix(code)
    grams, owners = [one], [owner]
    for n in (2, 3):
        h = one[: len(code) - n + 1].copy()
        for k in range(1, n):
            h = mix(h * np.uint64(31) + one[k : len(code) - n + 1 + k])
        same = owner[n - 1 :] == owner[: len(owner) - n + 1]
        grams.append(h[same] ^ np.uint64(n << 56))
        owners.append(owner[n - 1 :][same])
    return (np.concatenate(grams) % np.uint64(BUCKETS)).astype(np.int64), np.concatenate(owners)


def _count_grams(batches):
    """Per batch and language: the n-gram counts that are not zero."""
    for batch in batches:
        by: dict[str, np.ndarray] = {}
        for lang, text in zip(batch.column("lang").to_pylist(), batch.column("text").to_pylist()):
            runs = letters(text)
            if runs:
                by.setdefault(lang, np.zeros(BUCKETS, np.int64))
                by[lang] += np.bincount(run_grams(runs)[0], minlength=BUCKETS)
        for lang, counts in by.items():
            hit = np.flatnonzero(counts)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(hit)), pa.array(hit), pa.array(counts[hit])], names=["lang", "bucket", "n"])


def shares(sizes: dict[str, int], total: int, least: int = LEAST_DOCS) -> dict[str, float]:
    """Rows to learn from for every language: small ones whole, what they leave is shared by the others."""
    out, left = {}, float(total)
    for i, (lang, n) in enumerate(sorted(sizes.items(), key=lambda x: x[1])):
        even = min(n, left / (len(sizes) - i))
        left -= even
        out[lang] = max(even, min(n, least))
    return out


def train(docs: DataFrame, train_docs: int = TRAIN_DOCS) -> tuple[list[str], np.ndarray]:
    """(languages, log-probabilities: buckets x languages) from about train_docs labelled rows.

    Languages share the sample as evenly as their rows allow; it is larger only where there are
    so many languages that LEAST_DOCS of each are more. What reaches the driver is one number
    per bucket and language.
    """
    rows = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out())
    sizes = rows.groupBy("lang").agg(F.count("*").alias("n")).orderBy("lang").collect()  # a row per language
    if not sizes:
        return [], np.zeros((BUCKETS, 0))
    each = shares({r["lang"]: r["n"] for r in sizes}, train_docs)
    rates = docs.sparkSession.createDataFrame([(r["lang"], each[r["lang"]] / r["n"]) for r in sizes], "lang string, rate double")
    # drawn by a hash of id and text, rows that repeat both once: no run draws others, none draws more
    mark = F.xxhash64(F.lit("langid"), "doc_id", "text")
    u = F.pmod("mark", F.lit(1 << 30)) / F.lit(float(1 << 30))
    picked = rows.select("lang", "text", mark.alias("mark")).join(maybe_broadcast(rates, len(sizes), 64), "lang").filter(u < F.col("rate"))
    sample = picked.dropDuplicates(["lang", "mark"]).select("lang", "text").repartition(16)
    counts = by_batches(sample, _count_grams, "lang string, bucket long, n long").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toPandas()
    langs = sorted(counts["lang"].unique())
    table = np.zeros((BUCKETS, len(langs)))
    table[counts["bucket"], counts["lang"].map({x: i for i, x in enumerate(langs)})] = counts["n"]
    table += 0.5
    return langs, np.log(table / table.sum(0))


def proportions(like: np.ndarray, count: np.ndarray, start: np.ndarray, steps: int = STEPS) -> tuple[np.ndarray, float]:
    """Mixture shares and log-likelihood; `like` is runs x languages, scaled per run."""
    share, total, last = start, count.sum(), -np.inf
    for _ in range(steps):
        mixed = like @ share
        fit = float(count @ np.log(mixed))
        share = share * (like.T @ (count / mixed)) / total
        if fit - last < 1e-4 * total:
            break
        last = fit
    return share, float(count @ np.log(like @ share))


def infer(log_like: np.ndarray, count: np.ndarray, penalty: float = PENALTY) -> tuple[np.ndarray, np.ndarray]:
    """(shares, posterior of each language as the only one) of a document's distinct runs."""
    width = log_like.shape[1]
    alone = count @ log_like
    posterior = np.exp(alone - alone.max())
    posterior /= posterior.sum()
    like = np.exp(log_like - log_like.max(1, keepdims=True)) + 1e-12
    cost = penalty * np.log(count.sum() + 1)
    chosen = np.arange(width)
    share, fit = proportions(like, count, np.full(width, 1 / width))
    while len(chosen) > 1:
        fewer = np.delete(np.arange(len(chosen)), share.argmin())
        start = share[fewer] + 1e-9
        if len(fewer) == 1:
            # the best single language, whichever the mixture ended with
            best = int(alone.argmax())
            less, less_fit, which = np.ones(1), float(count @ np.log(like[:, best])), np.array([best])
        else:
            less, less_fit = proportions(like[:, chosen[fewer]], count, start / start.sum())
            which = chosen[fewer]
        if less_fit + cost < fit:
            break
        chosen, share, fit = which, less, less_fit
    out = np.zeros(width)
    out[chosen] = share
    return out, posterior


def _predict(langs: list[str], table: np.ndarray):
    width = len(langs)

    def run(batches):
        known: dict[str, np.ndarray] = {}
        for batch in batches:
            names, scores, chosen, shares = [], [], [], []
            for text in batch.column("text"):
                runs = letters(text.as_py() or "") if width else []
                if not runs:
                    names.append("und"), scores.append(0.0), chosen.append([]), shares.append([])
                    continue
                count: dict[str, int] = {}
                for r in runs:
                    count[r] = count.get(r, 0) + 1
                new = [r for r in count if r not in known]
                if new:
                    if len(known) + len(new) > MEMORY:
                        known.clear()
                        new = list(count)
                    bucket, owner = run_grams(new)
                    sums = np.stack([np.bincount(owner, table[bucket, j], len(new)) for j in range(width)], 1)
                    known.update(zip(new, sums))
                share, posterior = infer(np.array([known[r] for r in count]), np.fromiter(count.values(), float, len(count)))
                best = int(share.argmax())
                mixed = np.flatnonzero(share > 0)
                names.append(langs[best])
                scores.append(float(share[best] * (posterior[best] if len(mixed) == 1 else 1.0)))
                chosen.append([langs[i] for i in mixed])
                shares.append([float(share[i]) for i in mixed])
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in batch.schema.names if c != "text"), pa.array(names, pa.string()), pa.array(np.clip(scores, 0, 1), pa.float64()), pa.array(chosen, pa.list_(pa.string())), pa.array(shares, pa.list_(pa.float64()))], names=[*(c for c in batch.schema.names if c != "text"), "lang_pred", "score", "languages", "shares"])
        known.clear()
        tidy()

    return run


RESULT = "lang_pred string, score double, languages array<string>, shares array<double>"


def identify(docs: DataFrame, model: tuple[list[str], np.ndarray]) -> DataFrame:
    """doc_id, held_out, lang_pred, score, languages and shares of every row; only the text is used."""
    columns = docs.select("doc_id", held_out().alias("held_out"), "text")
    kind = dict(docs.dtypes)["doc_id"]
    return by_batches(columns, _predict(*model), f"doc_id {kind}, held_out boolean, {RESULT}")


def accepted(docs: DataFrame, model: tuple[list[str], np.ndarray], least_share: float = 0.4) -> DataFrame:
    """The rows of `docs` whose main language is known and has at least `least_share` of the runs.

    All columns go through the inference task, so no join on doc_id is needed.
    """
    schema = ", ".join(f"`{n}` {t}" for n, t in docs.dtypes)
    names = docs.columns
    predict = _predict(*model)

    def run(batches):
        for batch in batches:
            view = pa.RecordBatch.from_arrays([batch.column(batch.schema.names.index("text"))], names=["text"])
            for out in predict(iter([view])):
                best = np.array([max(s, default=0.0) for s in out.column("shares").to_pylist()])
                ok = pa.array((best >= least_share).astype(bool))
                yield batch.filter(ok).select(names)
        tidy()

    return by_batches(docs, run, schema)


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = parquet(spark, sf_dir, "documents")
    return identify(docs.select("doc_id", "text"), train(docs))
