"""Benchmark decontamination by spaced seeds, with DataFrame functions only.

A seed is the hash of the tokens that a mask reads from a place on; the places that the mask skips may differ. For windows
of n tokens of which the rule lets k differ, a family of masks covers the rule if, wherever the k tokens
are, some mask at some place inside the window reads none of them: then every contaminated document
shares a seed with the item (`covers`; `family` takes the masks of FAMILIES, and for other windows an
unbroken mask as long as the longest run that must be left). The seeds of all test items are joined with
those at every place of every text; a hit names a text, an item and their offset. Around each hit the
two token sequences are laid over each other, and the text counts as contaminated if any window of the
aligned part agrees in enough of its tokens.

Tokens are lower-cased runs of characters other than space and tab to carriage return. Defined
results: null and blank texts have no tokens; texts and items of fewer than nine tokens have no
seeds: such items identify no passage; items with a null id count like others, and equal items are one
with its copies counted. Every row is judged by its own text, whatever its doc_id: null and repeated
ids change nothing, and equal texts have equal verdicts. Texts of any length are read whole. Extra
columns are ignored by `contamination`; `drop_contaminated` keeps them, whatever their names. Empty
tables give empty results, an empty benchmark contaminates nothing.
"""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import few_tasks, fits, fresh_names, materialise

#: Items of fewer tokens identify no passage.
MIN_ITEM = 9
# Masks that cover windows of so many tokens with so many substitutions.
FAMILIES: dict[tuple[int, int], tuple[tuple[int, ...], ...]] = {
    (13, 2): ((0, 1, 2, 4, 6, 7), (0, 1, 3, 6, 7, 8)),
    (10, 2): ((0, 1, 2, 4, 5), (0, 1, 3, 5, 6), (0, 1, 2, 5, 6)),
    (9, 1): ((0, 1, 2, 3, 5, 6), (0, 1, 3, 4, 5, 6)),
}
Mask = tuple[int, ...]


def covers(masks: tuple[Mask, ...], window: int, differ: int) -> bool:
    """Whether some mask at some place reads none of any `differ` tokens of a window."""
    placed = [{at + p for p in mask} for mask in masks for at in range(window - mask[-1])]
    return all(any(not reads & set(bad) for reads in placed) for bad in combinations(range(window), differ))


def seed_length(length: int, window: int, share: float) -> int:
    """The longest run that is sure to agree in any accepted window of an item of `length` tokens."""
    wide = min(length, window)
    return max(1, -(-(wide - may_differ(wide, share)) // (may_differ(wide, share) + 1)))


def may_differ(window: int, share: float) -> int:
    """The tokens of a window that may differ."""
    return window - next(k for k in range(window + 1) if k / window >= share)


def family(length: int, window: int, share: float) -> tuple[Mask, ...]:
    """Masks that cover the rule for items of `length` tokens."""
    wide = min(length, window)
    differ = may_differ(wide, share)
    # A family for shorter windows or more substitutions covers this one too; the longest window reads the most.
    fit = [k for k in FAMILIES if k[0] <= wide and k[1] >= differ]
    if fit:
        return FAMILIES[max(fit, key=lambda k: (k[0], -k[1]))]
    return (tuple(range(seed_length(length, window, share))),)


def token_hashes(text: Column) -> Column:
    """A 64-bit hash of each token, in order."""
    plain = F.trim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[\x09-\x0D]", " "))
    return F.when(plain == "", F.array().cast("array<bigint>")).otherwise(F.transform(F.split(plain, " +"), lambda w: F.xxhash64(w)))


def _placed_seeds(x: DataFrame, keys: list[str], masks: list[Mask]) -> DataFrame:
    """x(keys, tokens) -> keys, pos, seed: one row for each place and mask that fits there; none for texts under MIN_ITEM.

    Places and masks are exploded and the seeds are plain expressions, so that all of it is one compiled stage.
    """
    least = min(m[-1] for m in masks)
    long_enough = x.where(F.size("tokens") >= MIN_ITEM)
    placed = long_enough.select(*keys, "tokens", F.explode(F.sequence(F.lit(0), F.size("tokens") - (least + 1))).alias("pos"))
    seed = lambda m: F.when(F.col("pos") + m[-1] < F.size("tokens"), F.xxhash64(*[F.get("tokens", F.col("pos") + p) for p in m], F.lit(hash_of(m))))
    return placed.select(*keys, "pos", F.explode(F.array(*[seed(m) for m in masks])).alias("seed")).where("seed IS NOT NULL")


def hash_of(mask: Mask) -> int:
    """A number that tells a mask from others."""
    return sum(1 << p for p in mask)


def _once(value: Column, then) -> Column:
    """then(value), with value computed once: a name inside a function, which plans do not repeat."""
    return F.get(F.transform(F.array(value), then), 0)


def _agreement(own: Column, item: Column, offset: Column, window: int) -> Column:
    """The most agreeing tokens in any window of the aligned part; `offset` is the document place of the item's first token."""
    start = F.greatest(F.lit(0), -offset)
    wide = F.least(F.lit(window), F.size(item))

    def best(same: Column) -> Column:
        total = lambda i: F.aggregate(F.slice(same, i, wide), F.lit(0), lambda a, b: a + b)
        return F.when(F.size(same) < wide, F.lit(0)).otherwise(F.array_max(F.transform(F.sequence(F.lit(1), F.greatest(F.lit(1), F.size(same) - wide + 1)), total)))

    def aligned(tokens: Column) -> Column:
        length = F.greatest(F.lit(0), F.least(F.size(item) - start, F.size(tokens) - F.greatest(F.lit(0), offset)))
        agree = F.zip_with(F.slice(tokens, F.greatest(F.lit(0), offset) + 1, length), F.slice(item, start + 1, length), lambda a, b: F.when(a == b, 1).otherwise(0))
        return _once(agree, best)

    return _once(own, aligned)


def _verdicts(docs: DataFrame, benchmark: DataFrame, text_col: str, item_text: str, window: int, share: float, broadcast_bytes: int) -> DataFrame:
    """(text_key, n_items, agreement) of the contaminated texts, written to the shared folder."""
    items = benchmark.select(token_hashes(F.col(item_text)).alias("tokens")).where(F.size("tokens") >= MIN_ITEM)
    # Items are numbered by their tokens: equal items are one.
    items = items.groupBy("tokens").agg(F.count("*").alias("copies")).select(F.xxhash64("tokens").alias("item"), "tokens", "copies")
    items = materialise(few_tasks(items, benchmark.count()), "items")
    found_sizes = items.groupBy(F.least(F.size("tokens"), F.lit(window)).alias("n")).agg(F.sum(F.size("tokens")).alias("tokens")).collect()  # up to window
    sizes, all_tokens = sorted(r.n for r in found_sizes), sum(r.tokens for r in found_sizes)
    families: dict[tuple[Mask, ...], list[int]] = {}
    for n in sizes or [window]:
        families.setdefault(family(n, window, share), []).append(n)
    wanted = None
    for masks, lengths in families.items():  # items with the seeds of their own length
        some = _placed_seeds(items.where(F.least(F.size("tokens"), F.lit(window)).isin(lengths)), ["item"], list(masks))
        some = some.select("item", F.col("pos").alias("item_pos"), "seed")
        wanted = some if wanted is None else wanted.unionByName(some)
    wanted = materialise(few_tasks(wanted.distinct(), all_tokens * max(map(len, families))), "item-seeds")
    texts = docs.select(_text_key(text_col), token_hashes(F.col(text_col)).alias("tokens"))
    own = _placed_seeds(texts, ["text_key"], sorted({m for masks in families for m in masks}))
    hits = own.join(F.broadcast(wanted) if fits(wanted, broadcast_bytes) else wanted, "seed")
    # Three numbers a hit: written first, so that their bytes decide how they are joined with the texts.
    hits = materialise(hits.select("text_key", "item", (F.col("pos") - F.col("item_pos")).alias("offset")).distinct(), "hits")
    few, n_hits = F.broadcast(hits) if fits(hits, broadcast_bytes) else hits, hits.count()
    laid = docs.select(_text_key(text_col, "k"), F.col(text_col).alias("t")).join(few, F.col("k") == F.col("text_key"))
    own_items = items.select(F.col("item").alias("i"), F.col("tokens").alias("item_tokens"), "copies")
    laid = laid.join(F.broadcast(own_items) if fits(items, broadcast_bytes) else own_items, F.col("item") == F.col("i"))
    laid = laid.withColumn("n", _agreement(token_hashes(F.col("t")), F.col("item_tokens"), F.col("offset"), window))
    laid = laid.withColumn("agreement", F.col("n") / F.least(F.lit(window), F.size("item_tokens")))
    found = laid.where(F.col("agreement") >= share).groupBy("text_key", "item").agg(F.max("agreement").alias("agreement"), F.first("copies").alias("copies"))
    return materialise(few_tasks(found.groupBy("text_key").agg(F.sum("copies").alias("n_items"), F.max("agreement").alias("agreement")), n_hits), "contaminated")


def _text_key(text_col: str, name: str = "text_key") -> Column:
    """Texts are told apart by a 64-bit hash."""
    return F.xxhash64(F.col(text_col)).alias(name)


def contamination(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_text: str = "text", window: int = 13, share: float = 0.8, broadcast_bytes: int = 32 << 20) -> DataFrame:
    """doc_id, contaminated, n_items, agreement of every row of docs; agreement is the highest share of agreeing tokens in a window.

    Item seeds, hits and items are broadcast up to broadcast_bytes each, and shuffled beyond.
    """
    found = _verdicts(docs, benchmark, text_col, item_text, window, share, broadcast_bytes)
    found = F.broadcast(found) if fits(found, broadcast_bytes) else found
    out = docs.select(F.col(id_col).alias("doc_id"), _text_key(text_col, "k")).join(found, F.col("k") == F.col("text_key"), "left")
    return out.select("doc_id", F.col("n_items").isNotNull().alias("contaminated"), F.coalesce("n_items", F.lit(0)).cast("long").alias("n_items"), F.coalesce("agreement", F.lit(0.0)).alias("agreement"))


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_text: str = "text", window: int = 13, share: float = 0.8, broadcast_bytes: int = 32 << 20) -> DataFrame:
    """The rows of docs that hold no benchmark passage. Columns stay as they are."""
    name = fresh_names(docs, ["bad"])["bad"]
    bad = _verdicts(docs, benchmark, text_col, item_text, window, share, broadcast_bytes).select(F.col("text_key").alias(name))
    bad = F.broadcast(bad) if fits(bad, broadcast_bytes) else bad
    return docs.join(bad, F.xxhash64(F.col(text_col)) == F.col(name), "left_anti")
