"""Which answers a profile prefers.

Direct domination compares the choices that two trees hold; indirect domination compares plain
answers by way of the explained ones that shrink to them. Both are definitions for bounded sets (the
pairs are formed); ranking whole results uses levels instead, one aggregation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from prefsearch.sources.tables import materialize


def held_choices(masks: str, choices: dict[str, int]):
    """Names of the choices that a tree holds, from its tuples' masks."""
    union = F.aggregate(masks, F.lit(0).cast("long"), lambda a, m: a.bitwiseOR(m))
    named = [F.when(union.bitwiseAND(F.lit(m).cast("long")) == F.lit(m).cast("long"), F.lit(n)) for n, m in sorted(choices.items())]
    return F.array_compact(F.array(*named)) if named else F.array().cast("array<string>")


def own_level(masks: str, choices: dict[str, int], levels: dict[str, int]):
    """Lowest level of all choices that a tree holds, whatever it was computed for; null if none."""
    union = F.aggregate(masks, F.lit(0).cast("long"), lambda a, m: a.bitwiseOR(m))
    each = [F.when(union.bitwiseAND(F.lit(m).cast("long")) == F.lit(m).cast("long"), F.lit(levels[n])) for n, m in sorted(choices.items())]
    return F.array_min(F.array(*each)) if each else F.lit(None).cast("int")


def _beats(closed: list[tuple[str, str]]):
    """better -> list of worse, as a map of which choices something beats."""
    above: dict[str, list[str]] = {}
    for a, b in closed:
        above.setdefault(b, []).append(a)
    entries = [x for b in sorted(above) for x in (F.lit(b), F.array(*(F.lit(a) for a in sorted(above[b]))))]
    return F.create_map(*entries) if entries else F.create_map().cast("map<string,array<string>>")


def _dominates(mine: Column, other: Column, above) -> Column:
    """Some own choice is beaten by none of the other's."""
    none = F.array().cast("array<string>")
    return F.exists(mine, lambda w: ~F.arrays_overlap(F.coalesce(F.try_element_at(above, w), none), other))


def _set_pairs(trees: DataFrame) -> DataFrame:
    """x, y: pairs of the distinct sets of choices x that trees hold. There are at most as many sets as
    a profile has combinations of choices, however many trees."""
    sets = trees.select("x").distinct()
    return sets.join(sets.withColumnRenamed("x", "y"), F.lit(True))


#: Trees of a block when pairs of trees are formed: a task goes from one pair of blocks to the next.
BLOCK = 128


def _pairs_of_trees(judged: DataFrame, trees: DataFrame) -> DataFrame:
    """a, b and the other columns of judged (x, y: sets of choices): all pairs of trees of judged
    sets. Pairs of blocks of trees are dealt to tasks as numbers, and ids come in a block at a time,
    so that no task holds or joins all trees of one set at once."""
    n = trees.count()
    spark = trees.sparkSession
    dealt = F.pmod(F.xxhash64("answer_id"), F.lit(max(1, -(-n // BLOCK)))).cast("int")
    blocks = materialize(trees.groupBy("x", dealt.alias("i")).agg(F.collect_list("answer_id").alias("ids")), "blocks")
    left, right = blocks.withColumnRenamed("ids", "_a"), blocks.toDF("y", "j", "_b")
    pairs = judged.join(left.drop("_a"), "x").join(right.drop("_b"), "y")
    tasks = max(4 * spark.sparkContext.defaultParallelism, -(-n * n // 4_000_000))
    both = pairs.repartition(tasks, "x", "y", "i", "j").join(left, ["x", "i"]).join(right, ["y", "j"])
    return both.withColumn("a", F.explode("_a")).withColumn("b", F.explode("_b")).drop("_a", "_b", "i", "j")


def _stored(trees: DataFrame) -> DataFrame:
    return materialize(trees.select("answer_id", F.array_sort("choices").alias("x")), "dominance")


def directly_dominates(trees: DataFrame, closed: list[tuple[str, str]]) -> DataFrame:
    """winner, loser of all pairs of distinct trees. trees: answer_id, choices (array of names). The
    test is made on sets of choices; trees come in by equal sets."""
    above, trees = _beats(closed), _stored(trees)
    won = _set_pairs(trees).where((F.size("x") > 0) & _dominates(F.col("x"), F.col("y"), above))
    return _pairs_of_trees(won, trees).where("a <> b").select(F.col("a").alias("winner"), F.col("b").alias("loser"))


def compare(trees: DataFrame, closed: list[tuple[str, str]]) -> DataFrame:
    """first, second (first < second), relation: first, second, equal or incomparable."""
    above, trees = _beats(closed), _stored(trees)
    x, y = _dominates(F.col("x"), F.col("y"), above), _dominates(F.col("y"), F.col("x"), above)
    relation = F.when(x & y, "equal").when(x, "first").when(y, "second").otherwise("incomparable")
    judged = _set_pairs(trees).withColumn("relation", relation)
    return _pairs_of_trees(judged, trees).where("a < b").select(F.col("a").alias("first"), F.col("b").alias("second"), "relation")


def indirectly_dominates(explained: DataFrame, answers: DataFrame, closed: list[tuple[str, str]]) -> DataFrame:
    """winner, loser among plain answers. explained: answer_id, choices, shrunken (array). Answers
    that are reached with the same sets of choices are one class; classes are compared."""
    above = _beats(closed)
    trees = explained.select("answer_id", F.array_sort("choices").alias("choices"), "shrunken").dropDuplicates(["answer_id"])
    reach = trees.select("choices", F.explode("shrunken").alias("answer_id")).groupBy("answer_id").agg(F.array_sort(F.collect_set("choices")).alias("sets"))
    none = F.array().cast("array<array<string>>")
    all_ = answers.select("answer_id").distinct().join(reach, "answer_id", "left").select("answer_id", F.coalesce("sets", none).alias("sets"))
    reached = reach.select("sets").distinct()
    classes = reached.withColumnRenamed("sets", "a").join(all_.select(F.col("sets").alias("b")).distinct(), F.lit(True))
    won = classes.where(F.exists("a", lambda x: ~F.exists("b", lambda y: _dominates(y, x, above))))
    winners, losers = reach.select(F.col("answer_id").alias("winner"), F.col("sets").alias("a")), all_.select(F.col("answer_id").alias("loser"), F.col("sets").alias("b"))
    return won.join(winners, "a").join(losers, "b").where("winner <> loser").select("winner", "loser")


def projected_level(explained: DataFrame, answers: DataFrame) -> DataFrame:
    """answers with level: the lowest own level of the explained trees that shrink to them (null:
    no choice reaches them)."""
    reach = explained.select(F.explode("shrunken").alias("answer_id"), "own_level").groupBy("answer_id").agg(F.min("own_level").alias("level"))
    return answers.join(reach, "answer_id", "left")


def leftovers(explained: DataFrame, answers: DataFrame) -> DataFrame:
    """Answers that no explained tree shrinks to."""
    return answers.join(explained.select(F.explode("shrunken").alias("answer_id")).distinct(), "answer_id", "left_anti")
