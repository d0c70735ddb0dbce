"""Both distributions from attached text: expectation-maximisation, with or without a prior on the words.

A word of an entity's text comes from the background (share lam) or from one of the entity's pairs.  Each round
fuses the two posteriors into one ratio, n (1 - lam) sel voc / (lam bg + (1 - lam) sum sel voc); its sums by
(entity, pair) give the new sel, by (pair, word) the new voc.  Only an entity's own pairs ever carry weight, since
the frame joins text with pairs on the entity.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.text import normalised
from ..sources.tables import store


def training_frame(specs: DataFrame, bag: DataFrame, bg: DataFrame) -> DataFrame:
    """entity_id, word, n, bg, spec."""
    s = specs.select("entity_id", "spec").distinct()
    return bag.select("entity_id", "word", "n").join(bg.withColumnRenamed("p", "bg"), "word").join(s, "entity_id")


def initial_parameters(frame: DataFrame) -> tuple[DataFrame, DataFrame]:
    """First sel and voc from equal responsibilities over an entity's pairs."""
    share = 1.0 / F.count("*").over(Window.partitionBy("entity_id", "word"))
    return reestimate(frame.withColumn("e", F.col("n") * share))


def responsibilities(frame: DataFrame, sel: DataFrame, voc: DataFrame, lam: float) -> DataFrame:
    """Adds sv (sel voc), mix, pair_post, bg_post and e (expected count of the word for the pair)."""
    x = frame.join(voc.withColumnRenamed("p", "pv"), ["spec", "word"]).join(sel.withColumnRenamed("p", "ps"), ["entity_id", "spec"])
    x = x.withColumn("sv", F.col("ps") * F.col("pv"))
    x = x.withColumn("mix", F.sum("sv").over(Window.partitionBy("entity_id", "word")))
    whole = lam * F.col("bg") + (1 - lam) * F.col("mix")
    x = x.withColumn("pair_post", F.col("sv") / F.col("mix")).withColumn("bg_post", lam * F.col("bg") / whole)
    return x.withColumn("e", F.col("n") * (1 - lam) * F.col("sv") / whole)


def prior_rows(frame_specs: DataFrame, prior: DataFrame, mu: float) -> DataFrame:
    """(spec, word, e): pseudo-counts mu * prior of each pair's attribute."""
    return frame_specs.select("spec", F.substring_index("spec", "=", 1).alias("attribute")).distinct().join(prior, "attribute").select("spec", "word", (F.col("p") * mu).alias("e"))


def expected_counts(resp: DataFrame) -> DataFrame:
    """entity_id, spec, word, e: sums by (entity, pair), where word is null, and by (pair, word), where entity_id is null.

    Both come from one pass over the responsibilities, whose joins and window are the cost of a round.
    """
    return resp.groupingSets([["entity_id", "spec"], ["spec", "word"]], "entity_id", "spec", "word").agg(F.sum("e").alias("e"))


def reestimate(counts: DataFrame, pseudo: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """New sel and voc from responsibilities or, cheaper, from their stored `expected_counts`."""
    if "n" in counts.columns:
        counts = expected_counts(counts)
    sel = normalised(counts.where("word is null").select("entity_id", "spec", "e"), "entity_id", "e").select("entity_id", "spec", "p")
    counts = counts.where("entity_id is null").select("spec", "word", "e")
    if pseudo is not None:
        counts = counts.unionByName(pseudo)
    voc = normalised(counts.groupBy("spec", "word").agg(F.sum("e").alias("e")), "spec", "e").select("spec", "word", "p")
    return sel, voc


def text_loglik(frame: DataFrame, sel: DataFrame, voc: DataFrame, lam: float) -> DataFrame:
    """loglik of the attached text, one row."""
    r = responsibilities(frame, sel, voc, lam)
    once = r.groupBy("entity_id", "word").agg(F.first("n").alias("n"), F.first("bg").alias("bg"), F.first("mix").alias("mix"))
    return once.agg(F.sum(F.col("n") * F.log(lam * F.col("bg") + (1 - lam) * F.col("mix"))).alias("loglik"))


def fit_mixture(
    specs: DataFrame,
    bag: DataFrame,
    bg: DataFrame,
    lam: float = 0.5,
    max_iter: int = 20,
    tol: float = 1e-5,
    prior: DataFrame | None = None,
    mu: float = 0.0,
    frame: DataFrame | None = None,
) -> tuple[DataFrame, DataFrame, list[dict]]:
    """sel, voc and a trace of rounds.  Every round's parameters are stored in the shared folder, which cuts lineage
    and lets a lost executor cost one round; the log-likelihood is the only thing that comes to the driver.
    frame: a stored `training_frame` of the same tables, if there is one already."""
    frame = store(training_frame(specs, bag, bg), "frame") if frame is None else frame
    pseudo = store(prior_rows(frame.select("spec").distinct(), prior, mu), "pseudo") if prior is not None and mu > 0 else None
    even = frame.withColumn("e", F.col("n") / F.count("*").over(Window.partitionBy("entity_id", "word")))
    sel, voc = reestimate(store(expected_counts(even), "counts"), pseudo)
    trace, last = [], None
    for i in range(max_iter + 1):
        began = time.time()
        if tol > 0 or i == max_iter:
            now = text_loglik(frame, sel, voc, lam).first()["loglik"]
            trace.append({"iteration": i, "loglik": now, "gain": None if last is None else now - last, "seconds": time.time() - began})
            if last is not None and tol > 0 and abs(now - last) < tol * abs(last):
                break
            last = now
        if i == max_iter:
            break
        sel, voc = reestimate(store(expected_counts(responsibilities(frame, sel, voc, lam)), "counts"), pseudo)
    return sel, voc, trace


def fit_by_kind(specs: DataFrame, bags: dict[str, DataFrame], bg: DataFrame, weights: dict[str, float], **options) -> tuple[DataFrame, DataFrame]:
    """One model per kind of text, mixed by weights that sum to one; an entity or pair that a kind lacks leans on the others."""
    sels, vocs = None, None
    for kind, bag in bags.items():
        sel, voc, _ = fit_mixture(specs, bag, bg, **options)
        sel, voc = (x.withColumn("w", F.col("p") * weights[kind]).drop("p") for x in (sel, voc))
        sels, vocs = (sel, voc) if sels is None else (sels.unionByName(sel), vocs.unionByName(voc))
    sel = normalised(sels.groupBy("entity_id", "spec").agg(F.sum("w").alias("w")), "entity_id", "w").select("entity_id", "spec", "p")
    voc = normalised(vocs.groupBy("spec", "word").agg(F.sum("w").alias("w")), "spec", "w").select("spec", "word", "p")
    return sel, voc


def continue_fit(specs: DataFrame, new_text: DataFrame, bg: DataFrame, sel: DataFrame, voc: DataFrame, lam: float = 0.5, fresh: float = 0.1) -> tuple[DataFrame, DataFrame]:
    """One round over new text from stored parameters: what a batch of a log stream triggers.

    Entities without stored sel start even, and a share `fresh` of every pair's words starts from the new text, so that
    new words, pairs and entities are learned.  Entities and pairs that the new text does not touch keep their rows.
    """
    frame = training_frame(specs, new_text, bg)
    sel0, voc0 = initial_parameters(frame)
    sel1 = sel.unionByName(sel0.join(sel.select("entity_id").distinct(), "entity_id", "left_anti"))
    both = voc.withColumn("p", F.col("p") * (1 - fresh)).unionByName(voc0.withColumn("p", F.col("p") * fresh))
    voc1 = normalised(both.groupBy("spec", "word").agg(F.sum("p").alias("w")), "spec", "w").select("spec", "word", "p")
    got_sel, got_voc = reestimate(responsibilities(frame, sel1, voc1, lam))
    rest_sel = sel.join(got_sel.select("entity_id").distinct(), "entity_id", "left_anti").select("entity_id", "spec", "p")
    rest_voc = voc.join(got_voc.select("spec").distinct(), "spec", "left_anti").select("spec", "word", "p")
    return got_sel.unionByName(rest_sel), got_voc.unionByName(rest_voc)
