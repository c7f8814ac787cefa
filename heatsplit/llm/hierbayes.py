"""Quality by hierarchical empirical Bayes.

A logistic model on text statistics gives each document's own evidence.  Sums of
its probabilities per host and per directory of its path give posteriors: each
level is shrunk towards the level above it, hosts towards the global mean, with
a strength for each depth that the spread of the groups themselves implies
(method of moments), so sparse sites stay near what is above them.  A document's
final log odds are its own evidence plus its deepest level's log odds over the
global ones.

``url_levels`` gives a page's host and the directories of its path; any other
columns can be levels too.  Sums are made once for each chain of levels, as
partial aggregates before the shuffle, and rolled up from there, so a host with
a third of all rows is a row per task.  Training reads at most ``most_rows``
labelled rows outside the held-out fold.

Defined cases: null text has the statistics of an empty one; a null level is a
group of its own, and so is a text without any level; rows without labels don't
train, and without any training row every document's evidence is even odds;
scores at the threshold are kept; repeated rows count each; an empty table gives
an empty result.  Only the id, text, level and label columns are read.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD, id_fold, rows, staged

MOST_ROWS, RIDGE, ITERATIONS = 20_000, 1.0, 25
#: Weight of the deepest level's log odds, limits of the shrinkage strengths (in documents), and levels of a URL: host and directories.
SITE_WEIGHT, STRENGTH, DEPTH = 0.5, (10.0, 10_000.0), 3
STATISTICS = 13
MARKS = "#*$%&|<>"


def statistics(text: str | None) -> list[float]:
    """Statistics of a whole text, each within about 0 to 1."""
    words = WORD.findall(text) if text else []
    if not words:
        return [1.0] + [0.0] * (STATISTICS - 1)
    n, chars = len(words), sum(map(len, words))
    lines = [x for x in text.split("\n") if x.strip(" \t\r\f\v")]
    pairs = max(1, n - 1)
    marks = sum(map(text.count, MARKS))
    triple = set(zip(words, words[1:], words[2:]))
    return [
        0.0, min(1.0, np.log1p(n) / 10), min(1.0, chars / n / 20), marks / chars, text.count("|") / n,
        sum(map(str.isupper, words)) / n, text.count("!") / n, len(set(words)) / n, 1 - len(set(lines)) / max(1, len(lines)),
        1 - len(set(zip(words, words[1:]))) / pairs, 1 - len(triple) / max(1, n - 2) if n > 2 else 0.0,
        sum(map(str.isdigit, words)) / n, min(1.0, (text.count(".") + text.count(",")) / n),
    ]


def levels(*parts: Column) -> Column:
    """Nested groups of the values of some columns: the first, the first two, and so on.  Null is a value of its own."""
    named = [F.coalesce(F.concat(F.lit("="), p.cast("string")), F.lit("-")) for p in parts]
    return F.array(*(F.concat_ws("/", *named[: i + 1]) for i in range(len(named))))


def url_levels(url: Column, depth: int = DEPTH) -> Column:
    """Nested groups of a URL: its host, then the host with one directory of the path, with two, up to ``depth`` groups.  The last
    part of a path names the page itself and is no directory; query, fragment, port and letter case of the host don't count."""
    bare = F.regexp_replace(url, r"^[A-Za-z][A-Za-z0-9+.-]*://|^//|[?#].*$", "")
    parts = F.split(F.regexp_replace(bare, r"^([^/@]*@)?", ""), "/")
    host = F.concat(F.lit("="), F.regexp_replace(F.lower(F.element_at(parts, 1)), r":\d*$", ""))
    directories = F.filter(F.slice(parts, 2, F.greatest(F.size(parts) - 2, F.lit(0))), lambda p: p != "")
    chain = F.concat(F.array(host), F.slice(F.transform(directories, lambda p: F.concat(F.lit("="), p)), 1, depth - 1))
    nested = F.transform(chain, lambda _, i: F.array_join(F.slice(chain, 1, i + 1), "/"))
    return F.coalesce(nested, F.array(F.lit("-")))


#: What is cut from a page, in this order, and what stands for it.
_CUTS = ((r"(?is)<!--.*?-->|<(script|style|nav)\b.*?</\1\s*>", " "), (r"(?i)<br\s*/?>|</(?:p|div|li|h[1-6]|tr|article)\s*>", "\n"), (r"(?s)<[^>]*>", ""), (r"&nbsp;", " "), (r"&lt;", "<"), (r"&gt;", ">"), (r"&quot;", '"'), (r"&#39;", "'"), (r"&amp;", "&"))


def page_text(html: Column) -> Column:
    """The readable text of a page: no scripts, styles, navigation, comments and tags; block ends are line ends."""
    for pattern, put in _CUTS:
        html = F.regexp_replace(html, pattern, put)
    return html


def _expand(x: np.ndarray) -> np.ndarray:
    """Bias, statistics and their square roots (shares matter most near zero)."""
    return np.concatenate([np.ones((len(x), 1)), x, np.sqrt(np.abs(x))], axis=1)


def fit(x: np.ndarray, y: np.ndarray, ridge: float = RIDGE) -> np.ndarray:
    """Ridge logistic regression by Newton steps."""
    x = _expand(x)
    w = np.zeros(x.shape[1])
    for _ in range(ITERATIONS if len(y) else 0):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        slope = x.T @ (y - p) - ridge * w
        curve = (x * (p * (1 - p))[:, None]).T @ x + ridge * np.eye(len(w))
        step = np.linalg.solve(curve, slope)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def trained(docs: DataFrame, labels: DataFrame, id_col="doc_id", text_col="text", label_col="quality", most_rows: int = MOST_ROWS) -> np.ndarray:
    """Weights of the logistic model, from at most ``most_rows`` labelled rows outside the held-out fold."""
    wanted = labels.select(F.col(id_col).alias("k"), F.col(label_col).cast("double").alias("y")).where(F.col("y").isNotNull() & F.col("k").isNotNull() & (id_fold(F.col("k")) != 0))
    chosen = F.broadcast(wanted.withColumn("h", F.xxhash64("k")).orderBy("h", "k", "y").limit(most_rows))  # bounded by most_rows
    sample = docs.select(F.col(id_col).alias("k"), F.col(text_col).cast("string").alias("x")).join(chosen, "k").select("h", "y", "x")

    def measured(batches):
        for batch in rows(batches):
            found = [statistics(t) for t in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.list_(pa.float64()))], ["h", "y", "x"])

    table = sample.mapInArrow(measured, "h long, y double, x array<double>").toPandas().sort_values(["h", "y"])  # most_rows rows of numbers
    return fit(np.array(table["x"].tolist(), float).reshape(-1, STATISTICS), table["y"].to_numpy())


def evidence(docs: DataFrame, weights: np.ndarray, chain: Column, id_col="doc_id", text_col: str | Column = "text") -> DataFrame:
    """doc_id, levels, logit: each document's own evidence, clipped to +-8."""
    sent = docs.sparkSession.sparkContext.broadcast(weights)

    def scored(batches):
        for batch in rows(batches):
            x = np.array([statistics(t) for t in batch.column(1).to_pylist()], float).reshape(-1, STATISTICS)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(np.clip(_expand(x) @ sent.value, -8, 8))], ["doc_id", "levels", "logit"])

    text = text_col if isinstance(text_col, Column) else F.col(text_col)
    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), text.cast("string").alias("text"), chain.cast("array<string>").alias("levels"))
    return slim.mapInArrow(scored, "doc_id long, levels array<string>, logit double")


def _strength(groups: DataFrame) -> float:
    """Prior documents that the spread of group means s / n around their priors implies: p(1-p) / variance - 1, within STRENGTH."""
    within = F.col("prior") * (1 - F.col("prior"))
    r = groups.agg(F.avg(F.pow(F.col("s") / F.col("n") - F.col("prior"), 2) - within / F.col("n")).alias("between"), F.avg(within).alias("p")).first()
    if r["p"] is None:
        return STRENGTH[1]
    return float(np.clip(r["p"] / r["between"] - 1 if r["between"] > 0 else STRENGTH[1], *STRENGTH))


def _logit(p: Column) -> Column:
    return F.log(p / (1 - p))


def posteriors(found: DataFrame) -> DataFrame:
    """levels, posteriors (one for each level) and the global mean, for every chain of levels in ``evidence``'s rows."""
    p = 1 / (1 + F.exp(-F.col("logit")))
    chains = staged(found.groupBy("levels").agg(F.sum(p).alias("s"), F.count("*").alias("n")), "chains")
    total = chains.agg(F.sum("s").alias("s"), F.sum("n").alias("n"), F.max(F.size("levels")).alias("depth")).first()
    mean = min(max(total["s"] / total["n"], 1e-4), 1 - 1e-4) if total["n"] else 0.5
    out, known = chains.select("levels", "n", F.array().cast("array<double>").alias("posteriors")), None
    for depth in range(1, (total["depth"] or 0) + 1):
        here = F.element_at("levels", depth)
        groups = chains.where(F.size("levels") >= depth).groupBy(here.alias("group"), (F.element_at("levels", depth - 1) if depth > 1 else F.lit("")).alias("above")).agg(F.sum("s").alias("s"), F.sum("n").alias("n"))
        groups = groups.withColumn("prior", F.lit(mean)) if known is None else groups.join(known, "above")
        groups = staged(groups, "groups")
        k = _strength(groups)
        groups = groups.select("group", ((F.col("s") + k * F.col("prior")) / (F.col("n") + k)).alias("posterior"))
        known = groups.select(F.col("group").alias("above"), F.col("posterior").alias("prior"))
        out = out.withColumn("group", F.get("levels", F.lit(depth - 1))).join(groups, "group", "left").select("levels", "n", F.when(F.col("posterior").isNull(), F.col("posteriors")).otherwise(F.concat("posteriors", F.array("posterior"))).alias("posteriors"))
    return out.select("levels", "posteriors", F.lit(mean).alias("global_mean"), F.col("n").alias("group_docs"))


def quality(found: DataFrame, threshold: float = 0.5) -> DataFrame:
    """doc_id, own and combined probabilities, the posteriors of the host and of the deepest level, and kept (combined at least
    ``threshold``), for ``evidence``'s rows; other columns follow."""
    found = staged(found, "evidence")
    group = posteriors(found).withColumnRenamed("levels", "of")
    last = F.element_at("posteriors", -1)
    combined = F.col("logit") + SITE_WEIGHT * (_logit(last) - _logit(F.col("global_mean")))
    score = 1 / (1 + F.exp(-combined))
    own = [c for c in found.columns if c not in ("doc_id", "levels", "logit")]
    return found.join(group, F.col("levels") == F.col("of")).select(
        "doc_id", (id_fold(F.col("doc_id")) == 0).alias("held_out"), (1 / (1 + F.exp(-F.col("logit")))).alias("document_score"),
        F.element_at("posteriors", 1).alias("site_posterior"), last.alias("section_posterior"), score.alias("score"), (score >= threshold).alias("kept"),
        *own,
    )


def documents_and_pages(docs: DataFrame, labels: DataFrame, pages: DataFrame, threshold: float = 0.5, **options) -> DataFrame:
    """``quality`` of all documents (levels: source, language) and all pages (levels: host, directories of the path) under one model
    that labelled documents train.  A page's row has a null doc_id and its page_id."""
    weights = trained(docs, labels, **options)
    texts = evidence(docs, weights, levels(F.col("source"), F.col("lang"))).withColumn("page_id", F.lit(None).cast("long"))
    web = evidence(pages, weights, url_levels(F.col("url")), "page_id", page_text(F.col("html"))).withColumnRenamed("doc_id", "page_id").withColumn("doc_id", F.lit(None).cast("long"))
    return quality(texts, threshold).unionByName(quality(web.select(texts.columns), threshold))
