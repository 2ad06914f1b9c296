"""Mixing sources to target weights by weighted sampling without replacement.

Every document draws the exponential key -ln(u)/w, u from a seeded hash of the document and w its quality weight;
a source takes its documents by ascending key until their sizes fill its token budget. Whole epochs come first, the
rest of the budget is the fractional selection; the last document is taken in part, so a budget is met exactly.

No source is ever sorted as a whole. The key, as 1 - u**(1/w) in [0, 1), falls into one of many bins; sizes summed per
(source, bin) give the bin in which a budget ends, documents below are in, above are out, and only the documents of
that one bin per source are sorted and prefix-summed. The table of sources is small by contract: ``max_sources``.

Defined cases: null or empty text has size 0 and nothing is taken; a null source is a source of its own, ordered
last; ties of key are broken by doc_id, then text; repeated rows count each; an empty table gives an empty mix.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from localfirst.llm.common import free_prefix, materialize, text_of, word_count

CYCLE = (5.0, 2.0, 1.0)
MAX_EPOCHS = 3
_CUT = "source STRING, source_size BIGINT, target DOUBLE, epochs BIGINT, rest BIGINT"


def share_out(sizes: dict[str | None, int], cycle=CYCLE, total: float | None = None, max_epochs: float = MAX_EPOCHS) -> dict[str | None, float]:
    """Target of each source: ``total`` (the sum of all sizes unless given) by weight, none above max_epochs times its size."""
    names = sorted((s for s in sizes if s is not None)) + [s for s in sizes if s is None]
    weight = {s: cycle[i % len(cycle)] for i, s in enumerate(names)}
    left, free, target = float(sum(sizes.values()) if total is None else total), list(names), dict.fromkeys(names, 0.0)
    while free:
        unit = left / sum(weight[s] for s in free)
        over = [s for s in free if unit * weight[s] > max_epochs * sizes[s]]
        if not over:
            target.update({s: unit * weight[s] for s in free})
            break
        target.update({s: float(max_epochs * sizes[s]) for s in over})
        left -= sum(target[s] for s in over)
        free = [s for s in free if s not in set(over)]
    return target


def quality_weight(text: Column) -> Column:
    """0.5 to 1 by the share of letters and spaces among the characters."""
    odd = F.length(F.regexp_replace(text, r"[\p{L}\s]+", ""))
    return F.when(F.length(text) == 0, F.lit(1.0)).otherwise(1.0 - 0.5 * odd / F.length(text))


def _key(seed: int, tie: Column, quality: Column) -> Column:
    u = (F.pmod(F.xxhash64(F.lit(seed), F.col("doc_id").cast("long"), tie), F.lit(1 << 52)) + 0.5) / float(1 << 52)
    return -F.log(u) / quality


def _bin(key: Column, bins: Column) -> Column:
    return F.floor(bins * (1.0 - F.exp(-key))).cast("long")


def keyed(docs: DataFrame, seed: int = 17, quality: Column | None = None) -> DataFrame:
    """Adds __size, __key and __tie; row-local, so every later use of it agrees."""
    quality = quality_weight(text_of()) if quality is None else F.greatest(F.lit(0.5), F.least(F.lit(1.0), quality))
    tie = F.xxhash64(text_of())
    return docs.withColumns({"__size": word_count(text_of()), "__key": _key(seed, tie, quality), "__tie": tie})


def _cuts(base: DataFrame, cycle, total, max_epochs, max_sources: int) -> tuple[DataFrame, int]:
    """Per source its size, target, whole epochs and remaining words; and the number of documents."""
    per = base.groupBy("source").agg(F.sum("__size").alias("s"), F.count("*").alias("n")).limit(max_sources + 1).collect()
    if len(per) > max_sources:
        raise ValueError(f"more than {max_sources} sources: mixing works on a bounded list of sources")
    sizes = {r["source"]: r["s"] for r in per}
    target, rows = share_out(sizes, cycle, total, max_epochs), []
    for s, size in sizes.items():
        epochs = min(int(target[s] // size), int(max_epochs)) if size else 0
        rest = min(size, round(target[s] - epochs * size)) if epochs < max_epochs else 0
        rows.append((s, size, target[s], epochs, rest))
    return base.sparkSession.createDataFrame(rows, _CUT), sum(r["n"] for r in per)


def _last_cuts(base: DataFrame, cycle=CYCLE, total: float | None = None, max_epochs: int = MAX_EPOCHS, max_sources: int = 100_000, docs_per_bin: int = 5_000) -> DataFrame:
    """Per source its size, target, epochs, rest, the number of bins, and the bin in which its rest ends with what lies before."""
    cuts, n = _cuts(base, cycle, total, max_epochs, max_sources)
    bins = max(64, math.ceil(n / docs_per_bin))
    same = F.col("s").eqNullSafe(F.col("source"))
    sums = base.withColumn("__bin", _bin(F.col("__key"), F.lit(bins))).groupBy(F.col("source").alias("s"), "__bin").agg(F.sum("__size").alias("in_bin"))
    upto = Window.partitionBy("s").orderBy("__bin").rowsBetween(Window.unboundedPreceding, 0)
    ends = sums.withColumn("upto", F.sum("in_bin").over(upto)).join(F.broadcast(cuts.select("source", "rest")), same)
    ends = ends.where((F.col("upto") >= F.col("rest")) & (F.col("upto") - F.col("in_bin") < F.col("rest"))).select("s", F.col("__bin").alias("__end"), (F.col("upto") - F.col("in_bin")).alias("__before"))
    return cuts.join(ends, same, "left").drop("s").withColumn("bins", F.lit(bins)).coalesce(1)


def take(base: DataFrame, cuts: DataFrame | None = None, **how) -> DataFrame:
    """``base``: doc_id, source, __size, __key, __tie (materialised). Adds source_size, target and taken."""
    cuts = materialize(_last_cuts(base, **how), "mix-cuts") if cuts is None else cuts
    rows = base.join(F.broadcast(cuts.withColumnRenamed("source", "__source")), F.col("source").eqNullSafe(F.col("__source"))).drop("__source")
    rows = rows.withColumn("__bin", _bin(F.col("__key"), F.col("bins"))).drop("bins")
    inside = F.col("__bin") == F.col("__end")
    running = Window.partitionBy("source").orderBy("__key", "doc_id", "__tie").rowsBetween(Window.unboundedPreceding, 0)
    last = rows.where(inside).withColumn("__upto", F.sum("__size").over(running))
    part = F.greatest(F.lit(0), F.least(F.col("__size"), F.col("rest") - F.col("__before") - (F.col("__upto") - F.col("__size"))))
    last = last.withColumn("__part", part).drop("__upto")
    other = rows.where(~inside | F.col("__end").isNull()).withColumn("__part", F.when(F.col("__bin") < F.col("__end"), F.col("__size")).otherwise(F.lit(0)))
    out = other.unionByName(last)
    return out.withColumn("taken", (F.col("epochs") * F.col("__size") + F.col("__part")).cast("long"))


def mix(docs: DataFrame, seed: int = 17, **how) -> DataFrame:
    """Per document: doc_id, size, source_size, target, taken."""
    base = materialize(keyed(docs.select("doc_id", F.col("source").cast("string").alias("source"), "text"), seed).select("doc_id", "source", "__size", "__key", "__tie"), "mix-keys")
    return take(base, **how).select("doc_id", F.col("__size").alias("size"), "source_size", "target", "taken")


def first_words(text: Column, n: Column) -> Column:
    """The text up to the end of its n-th word: cut where a word ends, joined again."""
    return F.array_join(F.slice(F.split(text, r"(?<=[^\x20\x09-\x0D])(?=[\x20\x09-\x0D])"), F.lit(1), n.cast("int")), "")


def mixed_documents(docs: DataFrame, seed: int = 17, **how) -> DataFrame:
    """The mix itself: each document as often as it is taken, the last one of a source cut after its taken words.

    How often a document is taken whole follows from its own key and the cuts of its source, so texts don't move; only
    documents of the bin in which a source's budget ends are looked up."""
    source = F.col("source").cast("string")
    base = materialize(keyed(docs.select("doc_id", source.alias("source"), "text"), seed).select("doc_id", "source", "__size", "__key", "__tie"), "mix-keys")
    cuts = materialize(_last_cuts(base, **how), "mix-cuts")
    takes = take(base, cuts).where("__bin = __end AND taken > 0").groupBy("source", "doc_id", "__tie").agg(F.sum("taken").alias("taken"), F.count("*").alias("rows"))
    p = free_prefix(docs)
    c = {k: f"{p}{k}" for k in ("size", "key", "tie", "bin", "src", "bins", "epochs", "end", "none", "doc", "share", "copy", "cut")}
    quality = quality_weight(text_of())
    tie = F.xxhash64(text_of())
    rows = docs.withColumns({c["size"]: word_count(text_of()), c["key"]: _key(seed, tie, quality), c["tie"]: tie})
    known = cuts.select(F.col("source").alias(c["src"]), F.col("bins").alias(c["bins"]), F.col("epochs").alias(c["epochs"]), F.col("__end").alias(c["end"]))
    rows = rows.join(F.broadcast(known), source.eqNullSafe(F.col(c["src"]))).withColumn(c["bin"], _bin(F.col(c["key"]), F.col(c["bins"])))
    inside = F.coalesce(F.col(c["bin"]) == F.col(c["end"]), F.lit(False))
    whole = F.col(c["epochs"]) + F.when(F.col(c["bin"]) < F.col(c["end"]), 1).otherwise(0)
    far = rows.where(~inside).withColumn(c["share"], whole * F.col(c["size"]))
    wanted = takes.select(F.col("source").alias(c["none"]), F.col("doc_id").alias(c["doc"]), F.col("__tie").alias(p + "t"), F.floor(F.col("taken") / F.col("rows")).cast("long").alias(c["share"]))  # repeated rows share evenly
    near = rows.where(inside).join(wanted, F.col("doc_id").cast("long").eqNullSafe(F.col(c["doc"]).cast("long")) & (F.col(c["tie"]) == F.col(p + "t")) & source.eqNullSafe(F.col(c["none"]))).drop(c["none"], c["doc"], p + "t")
    both = far.unionByName(near).where((F.col(c["share"]) > 0) & (F.col(c["size"]) > 0))
    full, part = F.floor(F.col(c["share"]) / F.col(c["size"])).cast("int"), F.col(c["share"]) % F.col(c["size"])
    copies = both.withColumn(c["copy"], F.explode(F.sequence(F.lit(1), full + F.when(part > 0, 1).otherwise(0)))).withColumn(c["cut"], F.col(c["copy"]) > full)
    cut = F.col(c["cut"])
    out = copies.withColumn("text", F.when(cut, first_words(F.col("text"), part)).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(cut, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return out.select(*docs.columns)
