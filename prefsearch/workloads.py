"""Queries, profiles and logs of the experiments, on the given tables."""

from __future__ import annotations

import random
from itertools import product

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog
from prefsearch.operators.preferences import Profile

#: Profiles as (context, better, worse).
RUNNING = [("building", "nation_3", "asia"), ("building", "nation_7", "asia"), ("building", "nation_7", "high"), ("building", "1996", "urgent")]
INSIDE = [
    (("anvil", "brand#4"), "supplier#000000003", "nation_3"),
    (("anvil", "brand#4"), "supplier#000000007", "nation_3"),
    (("anvil", "brand#4"), "large", "supplier#000000007"),
]
AMBIGUOUS = [("medium", "brand#4", "nation_3"), ("medium", "red", "urgent")]
LONG_PATH = [(("promo", "nation_3"), "red", "blue")]
SUPPLIERS = [("red", f"supplier#00000000{n}", "urgent") for n in (3, 7, 9)]
LAYERS = [("nation_3", "nation_7"), ("1996", "1997"), ("urgent", "high"), ("asia", "europe"), ("red", "promo")]
FIVE_LEVELS = [("building", a, b) for x, y in zip(LAYERS, LAYERS[1:], strict=False) for a, b in product(x, y)]
CONTEXTS = [((), "red", "blue"), ("building", "nation_3", "asia"), (("building", "1996"), "urgent", "high"), (("1996", "asia"), "nation_7", "nation_3")]
COMPOSITE = [("promo", ("red", "nation_3"), ("blue", "nation_7"))]
#: A small log whose context d has two preferences at minf 0.3.
SMALL_LOG = [("1", ["x", "a"]), ("2", ["d", "b"]), ("3", ["d", "c"]), ("4", ["d", "y", "b"]), ("5", ["e", "f"]), ("6", ["d", "b"])]

PROFILES = {"running": RUNNING, "inside": INSIDE, "ambiguous": AMBIGUOUS, "long_path": LONG_PATH, "suppliers": SUPPLIERS, "five_levels": FIVE_LEVELS, "contexts": CONTEXTS, "composite": COMPOSITE}


def profile(name: str) -> Profile:
    return Profile.from_list(PROFILES[name])


def planted_groups(catalog: Catalog, rows: dict[str, int], words: int, x: float, seed: int) -> dict[str, frozenset[int]]:
    """Groups of planted keywords, drawn per relation: relation R holds a word with probability
    log|R| / (x log y), y the size of the largest relation. Free groups always exist; a word that no
    relation drew is held by none, and what needs it has no networks."""
    import math

    rnd = random.Random(seed)
    most = max(rows.values())
    held = {r: [w for w in range(words) if rnd.random() < math.log(max(n, 2)) / (x * math.log(most))] for r, n in rows.items()}
    # tuples of a relation hold one planted word each
    return {r: frozenset([0, *(1 << w for w in h)]) for r, h in held.items() if r in catalog.relations}


def plant_keywords(df: DataFrame, tid: str, words: list[str], p: float, seed: int = 0) -> DataFrame:
    """df with `planted`: an array of words, each drawn per tuple with probability p from a hash."""
    drawn = [F.when(F.pmod(F.xxhash64(F.col(tid), F.lit(w), F.lit(seed)), F.lit(1 << 30)) < int(p * (1 << 30)), F.lit(w)) for w in words]
    return df.withColumn("planted", F.array_compact(F.array(*drawn)))


def profile_table(spark: SparkSession, names: list[str] | None = None) -> DataFrame:
    out = None
    for n in names or list(PROFILES):
        df = profile(n).to_df(spark, n)
        out = df if out is None else out.unionByName(df)
    return out
