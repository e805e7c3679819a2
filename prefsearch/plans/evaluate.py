"""From networks to answer trees.

Two ways: one join plan per network (labels are filters), or one plan per unlabelled schema tree
that carries all keyword bits and tests every query Q or Q with a choice in the same pass (fused).
Joins follow the tree from its rarest leaf; leaves without keywords are filtered before joining.
Sizes decide about broadcasting: no side is forced.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable
from dataclasses import dataclass, field
from functools import reduce
from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from prefsearch.catalog import Catalog
from prefsearch.functions.masks import covering, irreducible
from prefsearch.operators.groups import Keywords, group_counts, groups_of, with_mask
from prefsearch.plans.networks import Network, schema_trees
from prefsearch.sources.tables import materialize

ANSWER = "network string, size int, keyword string, answer_id string, tids array<string>, masks array<bigint>"


class TooManyAnswers(ValueError):
    """The estimated number of answer trees is over the given limit."""


@dataclass
class Search:
    """A catalog's relations, masked for one set of keywords."""

    spark: SparkSession
    sf_dir: str
    catalog: Catalog
    keywords: Keywords
    most_answers: float | None = None
    counts: dict[tuple[str, int], int] = field(default_factory=dict)

    def __post_init__(self):
        if not self.counts:
            self.counts = group_counts(self.spark, self.sf_dir, self.catalog, self.keywords)
        self.groups = groups_of(self.counts)
        self.rows = {r: sum(n for (x, _), n in self.counts.items() if x == r) for r in self.catalog.relations}
        self._masked: dict[str, DataFrame] = {}
        self._briefs: dict[str, DataFrame] = {}
        self._repeated: dict[tuple[str, bool], bool] = {}
        self._firsts: dict[tuple, DataFrame] = {}
        self._lengths: dict[str, int] = {}

    def masked(self, relation: str) -> DataFrame:
        if relation not in self._masked:
            # a relation without any keyword is a mere connector: its text columns are not read
            words = self.keywords if self.groups.get(relation, frozenset([0])) != {0} else Keywords([])
            self._masked[relation] = with_mask(self.spark, self.sf_dir, self.catalog, relation, words)
        return self._masked[relation]

    def empty(self, schema: str = ANSWER) -> DataFrame:
        return self.spark.createDataFrame([], schema)

    # -- joins ------------------------------------------------------------------------------
    def estimate(self, net: Network, chosen: list[float]) -> float:
        """Rows of a network's join if keys are spread evenly."""
        out = 1.0
        for n in chosen:
            out *= n
        for _, parent, _ in net.edges:
            out /= max(1, self.rows[net.nodes[parent][0]])
        return out

    def join(self, net: Network, filters: list[Column | None], weight: list[float], distinct: list[tuple[int, int]], firsts: dict[int, DataFrame] | None = None, every: int = -1) -> DataFrame:
        """Columns t<k>, m<k> of every node, joined along the edges; filters apply before joining.
        distinct: pairs of nodes that must be different tuples. firsts: rows of nodes in place of
        masked() and its filter; `_next` in them is the part (every) of its leaf's mask that a row is for."""
        firsts = firsts or {}
        estimate = self.estimate(net, weight)
        if self.most_answers is not None and estimate > self.most_answers:
            raise TooManyAnswers(f"{net.canonical()}: about {estimate:.3g} answers, limit {self.most_answers:.3g}")

        def side(k: int) -> DataFrame:
            df = firsts.get(k)
            if df is None:
                df = self.masked(net.nodes[k][0])
                if filters[k] is not None:
                    df = df.where(filters[k])
            used = {fk.column if c == k else fk.key for c, p, fk in net.edges if k in (c, p)} | {"_next"} & set(df.columns)
            return df.select(F.col("tid").alias(f"t{k}"), F.col("mask").alias(f"m{k}"), *(F.col(c).alias(f"{c}_{k}") for c in sorted(used)))

        leaves = net.leaves()
        first = min(leaves, key=lambda k: (weight[k], k))
        out, inside = side(first), {first}
        while len(inside) < net.size:
            ready = [(c, p, fk) for c, p, fk in net.edges if (c in inside) != (p in inside)]
            c, p, fk = min(ready, key=lambda e: (weight[e[1] if e[0] in inside else e[0]], e[0], e[1]))
            new = p if c in inside else c
            on = [F.col(f"{fk.column}_{c}") == F.col(f"{fk.key}_{p}")]
            on += [F.col(f"t{a}") != F.col(f"t{b}") for a, b in distinct if new in (a, b) and (a in inside or b in inside)]
            if p in firsts and "_next" in firsts[p].columns and c in leaves:
                on.append(F.col(f"m{c}").bitwiseAND(F.lit(every).cast("long")) == F.col(f"_next_{p}"))
            out = out.join(side(new), reduce(lambda x, y: x & y, on))
            inside.add(new)
        return out

    # -- one plan per network ---------------------------------------------------------------
    def evaluate(self, net: Network, need: int, keyword: str | None = None) -> DataFrame:
        """Answer trees of a labelled network, labels being exact with respect to need."""
        wanted = F.lit(need).cast("long")
        filters = [F.col("mask").bitwiseAND(wanted) == F.lit(m).cast("long") for _, m in net.nodes]
        weight = [float(sum(n for (r, m), n in self.counts.items() if r == rel and m & need == mask)) for rel, mask in net.nodes]
        same = [(a, b) for a in range(net.size) for b in range(a + 1, net.size) if net.nodes[a] == net.nodes[b]]
        return self._shown(net, self.join(net, filters, weight, same), F.lit(keyword).cast("string"))

    def _shown(self, net: Network, rows: DataFrame, keyword: Column, *more: Column) -> DataFrame:
        tids = F.sort_array(F.array(*(F.col(f"t{k}") for k in range(net.size))))
        masks = F.array(*(F.col(f"m{k}") for k in range(net.size)))
        return rows.select(F.lit(net.canonical()).alias("network"), F.lit(net.size).alias("size"), keyword.alias("keyword"), F.array_join(tids, "|").alias("answer_id"), tids.alias("tids"), masks.alias("masks"), *more)

    def evaluate_all(self, nets: dict[str | None, tuple[int, list[Network]]]) -> DataFrame:
        """All networks of several queries: keyword -> (need, networks)."""
        parts = [self.evaluate(n, need, k) for k, (need, ns) in nets.items() for n in ns]
        return reduce(DataFrame.unionByName, parts) if parts else self.empty()

    # -- one plan per schema tree -----------------------------------------------------------
    def _possible(self, net: Network, need: int) -> bool:
        """Whether some labels of the leaves, with anything inside, are minimal for need."""
        leaves = net.leaves()
        if len(leaves) > bin(need).count("1") and net.size > 1:
            return False
        inner = 0
        for k in range(net.size):
            if k not in leaves:
                for m in self.groups.get(net.nodes[k][0], ()):
                    inner |= m
        options = [sorted({m & need for m in self.groups.get(net.nodes[k][0], ())}) for k in leaves]
        for masks in product(*options):
            held = 0
            for m in masks:
                held |= m
            own = all(m & ~_or(masks[:k] + masks[k + 1 :]) for k, m in enumerate(masks)) or net.size == 1
            if own and (held | inner) & need == need:
                return True
        return False

    def _able(self, needs: dict[str | None, int], size: int) -> list[tuple[Network, dict[str | None, int], bool]]:
        """Schema trees that can have answers, of which needs, and whether no other one of them joins
        the same relations."""
        able = []
        for net in schema_trees(self.catalog.graph, size):
            some = {k: need for k, need in needs.items() if self._possible(net, need)}
            if some:
                able.append((net, some))
        of = lambda net: sorted(r for r, _ in net.nodes)
        return [(net, some, sum(of(net) == of(other) for other, _ in able) == 1) for net, some in able]

    def fused(self, needs: dict[str | None, int], size: int, project: int | None = None, picks: int | None = None) -> DataFrame:
        """Answer trees for each of several needs at once (key: keyword, None for the query alone).
        With project (the query's mask), `shrunken` holds the ids of the query's own answers inside
        each tree. With picks, trees that a greedy choice of so many cannot take are not formed."""
        shapes = [net for net, _, _ in self._able(needs if project is None else {**needs, None: project}, size)] if picks is not None else []
        held = lambda rs, net: sum(r in rs for r, _ in net.nodes)
        # tuples of these relations: in trees taken before, other ones of this tree, one that is free
        most = lambda rs, net: ((picks or 1) - 1) * max(held(rs, x) for x in shapes) + held(rs, net)
        parts = []
        for net, able, alone in self._able(needs, size):
            parts.append(self._fused_tree(net, able, project, most if picks is not None and alone else None))
        schema = ANSWER + (", shrunken array<string>" if project is not None else "")
        return reduce(DataFrame.unionByName, parts) if parts else self.empty(schema)

    def _twins(self, net: Network, needs: dict[str | None, int], filters: list[Column | None], most: Callable[[set[str], Network], int], inside: Iterable[int] = ()) -> dict[int, DataFrame]:
        """Rows of nodes outside `inside`, only the first by id of those that are alike.

        Leaves with one mask and one link are alike: with one in place of the other a tree stays a
        tree with the same masks. So are inner nodes with one mask, one link and a leaf of one mask,
        together with that leaf. So many are kept (`most`, by relations) that, if a greedy choice took a
        tree with another tuple, one of these would be in no tree taken before and not in this one; with
        it the tree would be as far from all trees taken, or farther, and come earlier by id. Ids are
        compared as parts of joined ids, where the mark between them is larger than digits: one that
        is the beginning of another id of the tree may come later, some more allow for these."""
        if not self._summable(net):
            return {}
        every = _or(needs.values())
        leaves, names = net.leaves(), [f"{r}:" for r, _ in net.nodes]
        out: dict[int, DataFrame] = {}
        for k, (relation, _) in enumerate(net.nodes):
            up = [(p, fk) for c, p, fk in net.edges if c == k]
            down = [(c, fk) for c, p, fk in net.edges if p == k]
            again, is_last = names.count(names[k]) - 1, names[k] == max(names)
            if k in inside or len(up) != 1 or (is_last and again):
                continue
            (parent, link), both = up[0], {relation, *(net.nodes[c][0] for c, _ in down)}
            up_to = most(both, net) + (again * self._beginnings(relation) if again else 0)
            if self.rows[relation] <= 2 * up_to * self.rows[net.nodes[parent][0]]:
                continue  # few are alike
            chain = len(down) == 1 and down[0][0] in leaves and down[0][0] not in inside and names[k] < names[down[0][0]]
            if not (k in leaves or chain) or any(self._repeats(r) for r in both):
                continue
            key = (relation, link.column, every, up_to, is_last, k in leaves, *(net.nodes[c][0] for c, _ in down))
            if key not in self._firsts:
                held = F.col("mask").bitwiseAND(F.lit(every).cast("long"))
                rows = self.masked(relation)
                if filters[k] is not None:
                    rows = rows.where(filters[k])
                kind = [link.column, held]
                if chain:
                    w, fk = down[0]
                    ends = self.masked(net.nodes[w][0])
                    if filters[w] is not None:
                        ends = ends.where(filters[w])
                    ends = ends.select(F.col(fk.column).alias("_of"), held.alias("_next")).distinct()
                    rows = rows.join(ends, F.col(fk.key) == F.col("_of")).drop("_of")
                    kind.append("_next")
                order = Window.partitionBy(*kind).orderBy(F.col("tid") if is_last else F.concat("tid", F.lit("|")))
                self._firsts[key] = materialize(rows.withColumn("_n", F.dense_rank().over(order)).where(F.col("_n") <= up_to).drop("_n"), "firsts")
            out[k] = self._firsts[key]
        return out

    def _fitting(self, net: Network, needs: dict[str | None, int], most: Callable[[set[str], Network], int] | None = None, inside: Iterable[int] = ()) -> DataFrame:
        """Columns t<k>, m<k> of every node, and `_fits`: the places in needs of those that a tree is
        an answer of. most, inside: of tuples that are alike only the first ones, see _twins()."""
        every = _or(needs.values())
        leaves = net.leaves()
        some = F.col("mask").bitwiseAND(F.lit(every).cast("long")) != 0
        filters = [some if k in leaves else None for k in range(net.size)]
        if net.size == 1:
            filters = [reduce(lambda a, b: a | b, (F.col("mask").bitwiseAND(F.lit(n).cast("long")) == n for n in set(needs.values())))]
        weight = [float(sum(n for (r, m), n in self.counts.items() if r == rel and (k not in leaves or m & every))) for k, (rel, _) in enumerate(net.nodes)]
        same = [(a, b) for a in range(net.size) for b in range(a + 1, net.size) if net.nodes[a][0] == net.nodes[b][0]]
        firsts = self._twins(net, needs, filters, most, inside) if most is not None else {}
        rows = self.join(net, filters, weight, same, firsts, every)
        # a tree whose shape has symmetries is met once per symmetry; the least order of ids stays
        for image in _symmetries(net):
            mine, other = (F.array(*(F.col(f"t{k}") for k in order)) for order in (range(net.size), image))
            rows = rows.where(mine <= other)
        return _fits(net, rows, needs)

    def reached(self, needs: dict[str | None, int], size: int, q: int) -> DataFrame:
        """answer_id, distinct: the answers of q that the trees of needs shrink to. Of what is alike
        outside an answer, one tuple is enough."""
        parts = []
        for net, able, alone in self._able(needs, size):
            if not (alone and self._summable(net)):
                rows = self._fitting(net, able)
                parts.append(rows.select(F.explode(_shrunken(net, [F.col(f"m{k}") for k in range(net.size)], q)).alias("answer_id")))
                continue
            spare = max(bin(need & ~q).count("1") for need in able.values())
            for nodes in _subtrees(net):
                ends = sum(1 for k in nodes if sum(1 for c, p, _ in net.edges if k in (c, p) and c in nodes and p in nodes) <= 1)
                own = len(nodes) > 1 or any(m & q == q for m in self.groups.get(net.nodes[nodes[0]][0], ()))
                # each end of an answer, and each leaf outside it, holds a keyword of its own
                if own and (len(nodes) == 1 or ends <= bin(q).count("1")) and len(set(net.leaves()) - set(nodes)) <= spare:
                    rows = self._fitting(net, able, lambda *_: 1, nodes)
                    parts.append(rows.select(_part(net, [F.col(f"m{k}") for k in range(net.size)], q, nodes).alias("answer_id")).where("answer_id IS NOT NULL"))
        return reduce(DataFrame.unionByName, parts).distinct() if parts else self.empty("answer_id string")

    def _fused_tree(self, net: Network, needs: dict[str | None, int], project: int | None, most: Callable[[set[str], Network], int] | None = None) -> DataFrame:
        rows = self._fitting(net, needs, most)
        more = [_shrunken(net, [F.col(f"m{k}") for k in range(net.size)], project).alias("shrunken")] if project is not None else []
        names = F.array(*(F.lit(k).cast("string") for k in needs))
        shown = self._shown(net, rows, F.col("_fits"), *more)
        return shown.withColumn("_f", F.explode("keyword")).withColumn("keyword", F.get(names, F.col("_f"))).drop("_f")

    # -- counts without trees ---------------------------------------------------------------
    def tallied(self, needs: dict[str | None, int], size: int, distinct: bool = False) -> DataFrame:
        """size, keywords (those of needs that a tree is an answer of, null for the query alone), n:
        how many trees, as many as fused() has rows for each keyword, but most are not formed: what
        a tree fits depends on its tuples' masks alone, so tuples of equal masks and equal links
        are summed up before they are joined. With distinct, trees of the same tuples count once."""
        every = _or(needs.values())
        able = {}
        for net in schema_trees(self.catalog.graph, size):
            some = {k: need for k, need in needs.items() if self._possible(net, need)}
            if some:
                able[net] = some
        alike: dict[tuple[str, ...], list[Network]] = {}
        for net in able:
            alike.setdefault(tuple(sorted(r for r, _ in net.nodes)), []).append(net)
        parts = []
        for relations, nets in alike.items():
            names = lambda net: F.transform("_fits", lambda f: F.get(F.array(*(F.lit(k).cast("string") for k in able[net])), f))
            formed = []
            for net in nets:
                if (distinct and (len(nets) > 1 or any(self._repeats(r) for r in set(relations)))) or not self._summable(net):
                    formed.append(net)
                else:
                    parts.append(self._tally(net, able[net], every).select(F.lit(net.size).alias("size"), names(net).alias("keywords"), "n"))
            rows = [self._shown(net, self._fitting(net, able[net]), F.lit(None).cast("string"), names(net).alias("keywords")).select("size", "answer_id", "keywords") for net in formed]
            if rows:
                both = reduce(DataFrame.unionByName, rows)
                if distinct:
                    both = both.groupBy("size", "answer_id").agg(F.array_distinct(F.flatten(F.collect_list("keywords"))).alias("keywords"))
                parts.append(both.groupBy("size", "keywords").agg(F.count(F.lit(1)).alias("n")))
        if not parts:
            return self.empty("size int, keywords array<string>, n long")
        return reduce(DataFrame.unionByName, parts).groupBy("size", "keywords").agg(F.sum("n").alias("n"))

    def _brief(self, relation: str) -> DataFrame:
        """masked() with a hash in place of the id. Texts are looked through once: what holds keywords
        is kept in the shared folder."""
        if relation not in self._briefs:
            rows = self.masked(relation).withColumn("id", F.xxhash64("tid")).drop("tid")
            self._briefs[relation] = materialize(rows, "masked") if self.groups.get(relation, frozenset([0])) != {0} else rows
        return self._briefs[relation]

    def _repeats(self, relation: str, masks: bool = False) -> bool:
        """Whether two rows of a relation have one id (masks: with different masks)."""
        if (relation, masks) not in self._repeated:
            rows = self._brief(relation).groupBy("id").agg(F.count(F.lit(1)).alias("n"), F.min("mask").alias("a"), F.max("mask").alias("b"))
            self._repeated[relation, masks] = bool(rows.where("a <> b" if masks else "n > 1").limit(1).collect())
        return self._repeated[relation, masks]

    def _beginnings(self, relation: str) -> int:
        """How many ids of a relation can be beginnings of one other, at most."""
        if relation not in self._lengths:
            longest = self.masked(relation).agg(F.max(F.length("tid"))).first()[0]
            self._lengths[relation] = max(0, (longest or 0) - len(relation) - 2)
        return self._lengths[relation]

    def _summable(self, net: Network) -> bool:
        """A leaf holds a keyword that no other tuple holds, so it never is the same tuple as another
        node, if equal ids mean equal masks; two inner nodes of a relation may be, and need the ids."""
        for a in range(net.size):
            for b in range(a):
                if net.nodes[a][0] == net.nodes[b][0] and (not {a, b} & set(net.leaves()) or self._repeats(net.nodes[a][0], True)):
                    return False
        return True

    def _tally(self, net: Network, needs: dict[str | None, int], every: int) -> DataFrame:
        """_fits, n of one schema tree. Its nodes are summed up towards a root, by their link to the
        next node and the masks behind it."""
        leaves = net.leaves()
        held = F.col("mask").bitwiseAND(F.lit(every).cast("long"))
        sources = [k for k in range(net.size) if all(c == k for c, p, _ in net.edges if k in (c, p))]
        root = sources[0] if len(sources) == 1 else min(range(net.size), key=lambda k: (self.rows[net.nodes[k][0]], k))

        def summed(k: int, before: int | None) -> tuple[DataFrame, list[str]]:
            mine = {p if c == k else c: (fk.column if c == k else fk.key) for c, p, fk in net.edges if k in (c, p)}
            rows = self._brief(net.nodes[k][0])
            if k in leaves and net.size > 1:
                rows = rows.where(held != 0)
            rows = rows.select(held.alias(f"m{k}"), F.lit(1).cast("long").alias("n"), *(F.col(x).alias(f"{x}_{k}") for x in sorted(set(mine.values()))))
            masks = [f"m{k}"]
            for j in sorted(set(mine) - {before}):
                part, more = summed(j, k)
                rows = rows.join(part.withColumnRenamed("n", "_n"), F.col(f"{mine[j]}_{k}") == F.col(f"_link_{j}")).withColumn("n", F.col("n") * F.col("_n")).drop("_n", f"_link_{j}")
                masks += more
            if before is None:
                return rows.groupBy(masks).agg(F.sum("n").alias("n")), masks
            rows = rows.withColumn(f"_link_{k}", F.col(f"{mine[before]}_{k}"))
            by_key = any(p == k and c == before for c, p, _ in net.edges)
            if by_key and all(c == k for c, p, _ in net.edges if k in (c, p) and before not in (c, p)):
                return rows.select(*masks, f"_link_{k}", "n"), masks  # one row a key as it is
            return rows.groupBy(*masks, f"_link_{k}").agg(F.sum("n").alias("n")), masks

        rows, _ = summed(root, None)
        again = len(_symmetries(net)) + 1  # a tree is met once per symmetry
        return _fits(net, rows, needs).groupBy("_fits").agg(F.expr(f"sum(n) div {again}").alias("n"))


def _fits(net: Network, rows: DataFrame, needs: dict[str | None, int]) -> DataFrame:
    masks = [F.col(f"m{k}") for k in range(net.size)]
    fits = F.array_compact(F.array(*(F.when(covering(masks, need) & irreducible(masks, net.leaves(), need), F.lit(n)) for n, need in enumerate(needs.values()))))
    return rows.withColumn("_fits", fits).where(F.size("_fits") > 0)


def _or(masks: Iterable[int]) -> int:
    out = 0
    for m in masks:
        out |= m
    return out


def _symmetries(net: Network) -> list[list[int]]:
    """Other orders of the nodes that give the same schema tree."""
    near = {(c, p, fk) for c, p, fk in net.edges}
    out: list[list[int]] = []

    def place(done: list[int]) -> None:
        k = len(done)
        if k == net.size:
            if done != list(range(net.size)):
                out.append(done)
            return
        for j in range(net.size):
            if j in done or net.nodes[j] != net.nodes[k]:
                continue
            trial = [*done, j]
            if all((trial[c], trial[p], fk) in near for c, p, fk in net.edges if c <= k and p <= k):
                place(trial)

    place([])
    return out


def _subtrees(net: Network) -> list[list[int]]:
    near: dict[int, set[int]] = {k: set() for k in range(net.size)}
    for c, p, _ in net.edges:
        near[c].add(p)
        near[p].add(c)
    found = {frozenset([k]) for k in near}
    layer = set(found)
    while layer:
        layer = {s | {j} for s in layer for k in s for j in near[k] if j not in s} - found
        found |= layer
    return [sorted(s) for s in sorted(found, key=lambda s: (len(s), sorted(s)))]


def _shrunken(net: Network, masks: list[Column], q: int) -> Column:
    """Ids of all connected parts that are minimal for q."""
    return F.array_distinct(F.array_compact(F.array(*(_part(net, masks, q, nodes) for nodes in _subtrees(net)))))


def _part(net: Network, masks: list[Column], q: int, nodes: list[int]) -> Column:
    """Id of a connected part, null if it is not minimal for q."""
    inside = set(nodes)
    degree = {k: sum(1 for c, p, _ in net.edges if k in (c, p) and c in inside and p in inside) for k in nodes}
    some = [masks[k] for k in nodes]
    leaves = [n for n, k in enumerate(nodes) if degree[k] <= 1]
    part_id = F.array_join(F.sort_array(F.array(*(F.col(f"t{k}") for k in nodes))), "|")
    return F.when(covering(some, q) & irreducible(some, leaves, q), part_id)
