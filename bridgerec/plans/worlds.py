"""What most queries share: a rating view, its statistics, edges, tiers and pruned edges, each written once per run."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.types import IntegralType

from ..operators import blocks, evaluate, graph, paths, private, profiles, recommend
from ..sources import ratings
from ..sources.stages import Pick, in_slices, materialise, release

#: Neighbours kept per layer: the accuracy views take the usual 50, the layered view 10.
K_LAYERED, K_DENSE = 10, 50
SEED = "bridgerec"
#: Co-ratings of a slice, in both directions. Engines never write pairs of items: each table of theirs is made of them slice by slice, as all pairs at once take many times the input.
SLICE_MEETINGS = 96_000_000
#: Co-ratings of asked users with others, of a slice of these: the private choice of users writes their pairs.
SLICE_USER_MEETINGS = 8_000_000
#: The steps of paths, by domains and tiers of both ends.
STEPS = (
    "(a.domain = '{src}' and b.domain = '{tgt}' and a.tier = 'BB' and b.tier = 'BB') or (a.domain = '{src}' and b.domain = '{src}' and ((a.tier = 'NB' and b.tier = 'BB') or (a.tier = 'NN' and b.tier = 'NB')))"
    " or (a.domain = '{tgt}' and b.domain = '{tgt}' and ((a.tier = 'BB' and b.tier = 'NB') or (a.tier = 'NB' and b.tier = 'NN')))"
)
#: What engines read of pair edges.
LEAN = ["item_a", "item_b", "dom_a", "dom_b", "sim", "agree", "agree_norm", "dot", "n_common", "n_a", "n_b", "norm_a", "norm_b"]


@dataclass
class World:
    """Lazy, named intermediate frames of one rating view. ``train`` is what models see.

    ``staged``: path similarities by extending inside each domain, cutting to k and crossing, so
    that rows stay within k per item and stage; else by all paths between pruned edges. Staged
    worlds make pairs from users' lists and write only what is cut. ``kept``: ``train`` is written already. ``draws``: eps
    of private stand-ins that will be asked for, which a staged world draws along with the best ones.
    """

    train: DataFrame
    k: int
    src: str = "src"
    tgt: str = "tgt"
    staged: bool = False
    kept: bool = False
    draws: tuple[float, ...] = ()

    @cached_property
    def r(self) -> DataFrame:
        return self.train if self.kept else materialise(self.train, "ratings")

    @cached_property
    def stats(self) -> DataFrame:
        return materialise(graph.item_stats(self.r), "stats")

    @cached_property
    def pairs(self) -> DataFrame:
        p = graph.pair_stats(self.r, self.stats, c=self.centred)
        return in_slices(lambda pick: (p.select(LEAN) if self.staged else p).where(pick("item_a")), "pairs", self.slices)

    @cached_property
    def sizes(self) -> tuple[int, int]:
        """Co-ratings, in both directions, and the ratings of the longest profile."""
        x = self.r.groupBy("user").count().agg(F.sum(F.col("count") * F.col("count")), F.max("count")).first()
        return x[0] or 1, x[1] or 0

    @property
    def met(self) -> int:
        return self.sizes[0]

    @property
    def short(self) -> bool:
        """Whether profiles can go as lists; mapped ones are no longer than the ratings they come from."""
        return self.sizes[1] <= graph.HEAVY

    @cached_property
    def slices(self) -> int:
        return -(-self.met // SLICE_MEETINGS) if self.staged else 1

    @property
    def parts(self) -> int:
        """Tasks of a slice."""
        return -(-self.met // (blocks.TASK * self.slices))

    @cached_property
    def heavy(self) -> bool:
        """Whether items have too many raters for one task each (or names that are no numbers): their pairs are made by joins and windows."""
        return not self.numbered or (self.stats.agg(F.max("load")).first()[0] or 0) > graph.HEAVY

    @property
    def numbered(self) -> bool:
        return isinstance(self.r.schema["item"].dataType, IntegralType)

    @cached_property
    def bundles(self) -> DataFrame:
        return materialise(graph.bundles(graph.centred(self.r), self.stats, self.tiers), "bundles")

    def directed(self, where: str, pick: Pick) -> DataFrame:
        """Directed edges of one slice of items, made on the fly."""
        return graph.directed_pairs(graph.meetings(self.bundles, where, pick))

    def packed(self, pick: Pick, *ends: blocks.Ends) -> DataFrame:
        """Profiles of a slice's items for ``blocks``, without items that are too heavy for it."""
        return blocks.packed(self.bundles, list(ends), pick)

    def crowded(self, where: str) -> str:
        """Pairs of items that ``packed`` leaves out."""
        return f"({where}) and a.load > {graph.HEAVY}" if self.numbered else where

    def with_heavy(self, packed: Callable[[], DataFrame], heavy: Callable[[], DataFrame]) -> DataFrame:
        """Rows of the light items and, where there are any, of the heavy ones."""
        if not self.numbered:
            return heavy()
        return packed().unionByName(heavy()) if self.heavy else packed()

    def in_domain(self, domain: str) -> blocks.Ends:
        return (lambda x: x["domain"] == domain, lambda y: y["domain"] == domain)

    @cached_property
    def centred(self) -> DataFrame:
        c = graph.centred(self.r)
        return c if self.slices == 1 else materialise(c, "centred")

    @cached_property
    def tiers(self) -> DataFrame:
        if self.staged:
            return materialise(graph.rated_tiers(self.r), "tiers")
        return in_slices(lambda pick: graph.tiers(self.r, self.pairs).where(pick("item")), "tiers", self.slices)

    @cached_property
    def edges(self) -> DataFrame:
        """Pruned edges; a staged world has those that paths go along."""
        if self.staged:
            return in_slices(self.steps_of, "edges", self.slices)
        return in_slices(lambda pick: graph.top_k_by_tier(self.pairs, self.tiers, self.k).where(pick("item")), "edges", self.slices)

    def steps_of(self, pick: Pick) -> DataFrame:
        """``edges`` of one slice of items, in a staged world."""
        cols = ["item", "nbr", "dom", "nbr_dom", "tier", "nbr_tier", "sim", "agree", "agree_norm"]
        steps = [(self.src, "BB", self.tgt, "BB"), (self.src, "NB", self.src, "BB"), (self.src, "NN", self.src, "NB"), (self.tgt, "BB", self.tgt, "NB"), (self.tgt, "NB", self.tgt, "NN")]
        at = lambda domain, tier: lambda x: (x["domain"] == domain) & (x["tier"] == tier)
        names = F.element_at(F.array(*(F.struct(*(F.lit(v).alias(c) for c, v in zip(("dom", "tier", "nbr_dom", "nbr_tier"), s))) for s in steps)), F.col("grp") + 1)

        def light() -> DataFrame:
            e = blocks.nearest(self.packed(pick, *((at(*s[:2]), at(*s[2:])) for s in steps)), self.parts, self.k, agreeing=True)
            return e.withColumn("s", names).select("*", "s.*").select(cols)

        return self.with_heavy(light, lambda: graph.best_by_tier(self.directed(self.crowded(STEPS.format(src=self.src, tgt=self.tgt)), pick).where("agree > 0").select(cols), self.k))

    @cached_property
    def paths(self) -> DataFrame:
        """All paths with their items: what explains a similarity. Engines do without."""
        return materialise(paths.enumerate_paths(self.edges, self.tiers, self.src, self.tgt, trails=True), "paths")

    @cached_property
    def path_sims(self) -> DataFrame:
        if self.staged:
            return paths.staged(self.edges, self.tiers, self.k, self.src, self.tgt)
        return paths.aggregated(paths.enumerate_paths(self.edges, self.tiers, self.src, self.tgt))

    @cached_property
    def cross(self) -> DataFrame:
        """Path similarity with the direct edges kept."""
        return in_slices(self.cross_of, "cross", self.slices)

    @cached_property
    def far(self) -> DataFrame:
        """Path similarities of pairs without an edge of their own, among others. The edges go: no later step reads them."""
        fresh = "edges" not in self.__dict__
        x = materialise(paths.staged(self.edges, self.tiers, self.k, self.src, self.tgt, far=True), "far")
        if fresh:
            release(self.__dict__.pop("edges"))
        return x

    def cross_of(self, pick: Pick, crowded: bool = False) -> DataFrame:
        """``cross`` of one slice of source items; ``crowded``: of those alone that ``packed`` leaves out."""
        if not self.staged:
            return paths.with_direct(self.path_sims, self.pairs, self.src, pick)
        far, where = self.far, f"a.domain = '{self.src}' and b.domain = '{self.tgt}'"
        if crowded:
            where = self.crowded(where)
            if self.numbered:
                far = far.join(self.stats.where(F.col("load") > graph.HEAVY).select(F.col("item").alias("src_item")), "src_item", "left_semi")
        direct = self.directed(where, pick)
        direct = direct.select(F.col("item").alias("item_a"), F.col("nbr").alias("item_b"), F.lit(self.src).alias("dom_a"), F.lit(self.tgt).alias("dom_b"), "sim")
        return paths.with_direct(far, direct, self.src, pick)

    def standins(self, eps: list[float | None], name: str, seed: str = SEED) -> DataFrame:
        """(eps, src_item, tgt_item, path_sim): of each source item's cross-domain pairs the private draw for each eps, and the best for None. Staged worlds write that alone."""
        grid = self.r.sparkSession.range(1).select(F.explode(F.array(*map(F.lit, eps))).alias("eps")).where("eps is not null")

        def chosen(cs: DataFrame) -> DataFrame:
            """By joins and windows."""
            drawn = profiles.private_grid(cs, grid, seed).join(cs.select("src_item", "tgt_item", "path_sim"), ["src_item", "tgt_item"])
            best = profiles.best(cs).select(F.lit(None).cast("double").alias("eps"), "src_item", "tgt_item", "path_sim")
            return best.unionByName(drawn) if None in eps and len(eps) > 1 else best if None in eps else drawn.select(best.columns)

        if not self.staged or "cross" in self.__dict__:
            return chosen(self.cross)

        def light(pick: Pick) -> DataFrame:
            ends, far = (lambda x: x["domain"] == self.src, lambda y: y["domain"] == self.tgt), self.far
            if self.heavy:
                far = far.join(self.stats.where(F.col("load") > graph.HEAVY).select(F.col("item").alias("src_item")), "src_item", "left_anti")
            return blocks.standins(self.packed(pick, ends).unionByName(blocks.far_rows(far, pick)), self.parts, profiles.SENSITIVITY, eps, seed)

        return in_slices(lambda pick: self.with_heavy(lambda: light(pick), lambda: chosen(self.cross_of(pick, crowded=True))), name, self.slices)

    @cached_property
    def chosen(self) -> DataFrame:
        """The best stand-ins, and the draws for ``draws``, in one pass over the pairs."""
        return self.standins([None, *self.draws], "mapping")

    @cached_property
    def mapping(self) -> DataFrame:
        if not self.staged or "cross" in self.__dict__:
            return materialise(profiles.best(self.cross), "mapping")
        return self.chosen.where("eps is null").select("src_item", "tgt_item", "path_sim", F.lit(1).alias("rank"))

    @cached_property
    def profile(self) -> DataFrame:
        return materialise(profiles.mapped(self.r, self.mapping, self.src, self.tgt), "profile")

    @cached_property
    def nbrs(self) -> DataFrame:
        """Item neighbours inside the target domain."""
        if self.staged:
            return in_slices(self.nbrs_of, "neighbours", self.slices)
        return materialise(recommend.item_neighbours(self.pairs, self.k, self.tgt), "neighbours")

    def nbrs_of(self, pick: Pick) -> DataFrame:
        """``nbrs`` of one slice of items. Staged worlds make them on the fly, unless they are written already: predictions read them once."""
        if self.staged and "nbrs" not in self.__dict__:
            return self.nearest_of(pick, self.in_domain(self.tgt), f"a.domain = '{self.tgt}' and b.domain = '{self.tgt}'")
        return self.nbrs.where(pick("item"))

    def nearest_of(self, pick: Pick, ends: blocks.Ends, where: str) -> DataFrame:
        """The k most similar of each item of a slice; ``where`` says what ``ends`` take."""
        light = lambda: blocks.nearest(self.packed(pick, ends), self.parts, self.k).select("item", "nbr", "sim", "rank")
        return self.with_heavy(light, lambda: recommend.ranked(self.directed(self.crowded(where), pick), self.k))

    @cached_property
    def all_nbrs(self) -> DataFrame:
        """Item neighbours in both domains."""
        if self.staged:
            return in_slices(self.all_nbrs_of, "all-neighbours", self.slices)
        return materialise(recommend.item_neighbours(self.pairs, self.k), "all-neighbours")

    def all_nbrs_of(self, pick: Pick) -> DataFrame:
        """``all_nbrs`` of one slice of items, as ``nbrs_of``."""
        if self.staged and "all_nbrs" not in self.__dict__:
            return self.nearest_of(pick, (lambda x: F.lit(True), lambda y: F.lit(True)), "true")
        return self.all_nbrs.where(pick("item"))

    def scratch(self, df: DataFrame, *more: DataFrame) -> DataFrame:
        """A written frame (and others) of one result, to be emptied with ``tidy``."""
        self.__dict__.setdefault("scratched", []).extend([df, *more])
        return df

    def tidy(self) -> None:
        release(*self.__dict__.pop("scratched", []))

    def release(self) -> None:
        """Empties the written frames, once results made of them have been read."""
        self.tidy()
        release(*(p for _, p in self.__dict__.pop("asked", [])), *(x for x in self.__dict__.values() if isinstance(x, DataFrame)))

    def predicted(self, nbrs: Callable[[Pick], DataFrame], profile: DataFrame, wanted: DataFrame | None, **how) -> DataFrame:
        """Item-based predictions, a slice of items at a time. ``nbrs``: the neighbours of a slice's items; ``how``: as for ``item_predict``."""
        if self.slices == 1:
            return recommend.item_predict(nbrs(lambda c: F.lit(True)), profile, self.stats, wanted=wanted, short=self.short, **how)
        profile = self.scratch(materialise(profile, "asked"))
        of = lambda pick: None if wanted is None else wanted.where(pick("item"))
        return self.scratch(in_slices(lambda pick: recommend.item_predict(nbrs(pick), profile, self.stats, wanted=of(pick), short=self.short, **how), "predicted", self.slices))

    @cached_property
    def target(self) -> DataFrame:
        return self.r.where(F.col("domain") == self.tgt)

    def asked_profile(self, users: DataFrame) -> DataFrame:
        """Mapped profiles of the asked users behind what they rated in the target domain. No other user's ratings are mapped."""
        of = self.__dict__.setdefault("asked", [])
        if not any(u is users for u, _ in of):
            of.append((users, materialise(profiles.mapped(self.rated_by(users), self.mapping, self.src, self.tgt), "profile")))
        return profiles.with_native(next(p for u, p in of if u is users), self.r, self.tgt)

    def rated_by(self, users: DataFrame) -> DataFrame:
        return self.r.join(users, "user", "left_semi")

    def item_pred(self, users: DataFrame, fill: str = "skip", alpha: float | None = None, wanted: DataFrame | None = None) -> DataFrame:
        return self.predicted(self.nbrs_of, self.asked_profile(users), wanted, fill=fill, alpha=alpha)

    def among(self, users: DataFrame, own: DataFrame) -> DataFrame:
        """The target domain's ratings with the asked users' profiles in place of what they rated."""
        rest = self.target.join(users, "user", "left_anti").select("user", "item", F.col("stars").cast("double").alias("stars"))
        return rest.unionByName(own.select("user", "item", "stars"))

    def user_pred(self, users: DataFrame, alpha: float | None = None, wanted: DataFrame | None = None) -> DataFrame:
        """User-based: the asked users' mapped profiles stand among the target domain's users.

        A decay by age needs nothing but the user's own ratings, so only the item-based form has it.
        """
        if alpha is not None:
            raise ValueError("time weights need the item-based recommender")
        own = self.scratch(materialise(self.asked_profile(users), "asked"))
        both = self.crowd(self.among(users, own), users)
        return recommend.user_predict(both.nearest(self.k), both.y, own=own, wanted=wanted, short=self.short)

    def remote_pred(self, users: DataFrame, wanted: DataFrame | None = None) -> DataFrame:
        """``recommend.remote_neighbours`` of the asked users."""
        own = self.r.where(F.col("domain") == self.src)
        near = self.crowd(own, users, self.target.select("user").distinct()).nearest(self.k)
        return recommend.user_predict(near, self.target, own=own, wanted=wanted, short=self.short)

    def crowd(self, r: DataFrame, users: DataFrame, others: DataFrame | None = None) -> Crowd:
        """Asked users and those that they are compared with, by ratings ``r``: ``others``, or all that are not asked."""
        y = self.scratch(materialise(recommend.centred_users(r), "centred-users"))
        return Crowd(self, y, users, others)

    def private_profile(self, users: DataFrame, eps: float | DataFrame, seed: str = SEED) -> DataFrame:
        """The asked users' private profiles; with a table of eps, one for each."""
        by = () if isinstance(eps, float) else ("eps",)
        each = [x["eps"] for x in eps.collect()] if by else [eps]
        if self.staged and seed == SEED and set(each) <= set(self.draws):
            m = self.chosen.where(F.col("eps").isin(each))
        else:
            m = self.standins(each, "private-standins", seed)
            if getattr(m, "_stage_path", None):
                self.scratch(m)
        m = m.select(*by, "src_item", "tgt_item")
        return profiles.with_native(profiles.mapped(self.rated_by(users), m, self.src, self.tgt, by=by), self.r, self.tgt, by)

    @cached_property
    def ss(self) -> DataFrame:
        """Engines choose among items of the target domain, and ask for no other pairs."""
        p, c = self.pairs, self.centred
        if self.staged:
            p, c = p.where((F.col("dom_a") == self.tgt) & (F.col("dom_b") == self.tgt)), c.where(F.col("domain") == self.tgt)
        return in_slices(lambda pick: private.sensitivity(self.r, p, c=c).where(pick("item_a")), "sensitivity", self.slices)

    def private_nbrs(self, budget: private.PrivacyBudget, grid: DataFrame | None = None, seed: str = SEED) -> DataFrame:
        """Private item neighbours with noisy similarities; ``grid``: a table of eps2 or k."""
        if self.staged and "ss" not in self.__dict__ and self.slices > 1:
            return self.scratch(in_slices(lambda pick: self.private_nbrs_of(pick, budget, grid, seed), "private-neighbours", self.slices))
        return self.private_nbrs_of(lambda c: F.lit(True), budget, grid, seed)

    def private_nbrs_of(self, pick: Pick, budget: private.PrivacyBudget, grid: DataFrame | None = None, seed: str = SEED) -> DataFrame:
        """``private_nbrs`` of one slice of items, made on the fly. Sensitivities that are there are taken."""
        if not self.staged or "ss" in self.__dict__:
            s = private.scored(self.pairs, self.ss, budget, self.tgt, grid).where(pick("item"))
            return private.noisy_neighbours(private.neighbours(s, seed), seed)
        cols = ["item", "nbr", "sim", "ss", "eps2", "k", "rank"]

        def light() -> DataFrame:
            return blocks.drawn(self.packed(pick, self.in_domain(self.tgt)), self.parts, private.settings(budget, grid), budget.rho, private.FLOOR, seed)

        def heavy() -> DataFrame:
            where = self.crowded(f"a.domain = '{self.tgt}' and b.domain = '{self.tgt}'")
            return private.neighbours(private.scored_meetings(graph.meetings(self.bundles, where, pick), budget, grid), seed).select(cols)

        return private.noisy_neighbours(self.with_heavy(light, heavy), seed)

    def private_item_pred(self, users: DataFrame, budget: private.PrivacyBudget, alpha: float | None = None, seed: str = SEED, wanted: DataFrame | None = None) -> DataFrame:
        return self.predicted(lambda pick: self.private_nbrs_of(pick, budget, seed=seed), self.private_profile(users, budget.eps, seed), wanted, alpha=alpha)

    def private_user_pred(self, users: DataFrame, budget: private.PrivacyBudget, seed: str = SEED, wanted: DataFrame | None = None, grid: DataFrame | None = None, by: tuple[str, ...] = (), own: DataFrame | None = None) -> DataFrame:
        """The asked users' private profiles (``own``, if made already) among the target domain's users, and the private choice of users. ``by``: columns of ``grid``."""
        if own is None:
            own = self.scratch(materialise(self.private_profile(users, budget.eps, seed), "private-profile"))
        both, last = self.crowd(self.among(users, own), users), []

        def of(pick: Pick) -> DataFrame:
            """Of a slice of the asked users; the pairs of the slice before have been read."""
            release(*last)
            pairs = materialise(both.drawn(budget, grid, seed, pick), "user-pairs")
            last[:] = [pairs]
            return recommend.user_predict(pairs, both.y, own=own, by=by, wanted=None if wanted is None else wanted.where(pick("user")), short=self.short)

        n = user_slices(both.y, users)
        p = of(lambda c: F.lit(True)) if n == 1 else self.scratch(in_slices(of, "predicted", n))
        self.scratch(*last)
        return p


@dataclass
class Crowd:
    """Asked users among others, by written ``centred_users``. Their pairs are made in numpy, but those of asked users whose items have more than ``graph.HEAVY`` blocks of raters (or names that are no numbers)."""

    world: World
    y: DataFrame
    users: DataFrame
    others: DataFrame | None

    @cached_property
    def bundles(self) -> DataFrame:
        listed = self.y.select("user").distinct().join(self.users, "user", "left_anti") if self.others is None else self.others
        return self.world.scratch(materialise(recommend.rater_bundles(self.y, self.users, listed), "raters"))

    @cached_property
    def sizes(self) -> tuple[int, int]:
        """What asked users and the others rated in common, and the largest load of an asked user."""
        ends = F.filter("es", lambda x: x["asked"]), F.filter("es", lambda x: x["listed"])
        per = self.bundles.groupBy("user").agg(F.sum(F.size(ends[0])).alias("a"), F.sum(F.size(ends[1])).alias("b"), F.max(F.array_max(F.transform(ends[0], lambda x: x["load"]))).alias("load"))
        x = per.agg(F.sum(F.col("a") * F.col("b")), F.max("load")).first()
        return x[0] or 1, x[1] or 0

    def rows(self, light: Callable[[DataFrame, int], DataFrame], heavy: Callable[[DataFrame], DataFrame], pick: Pick) -> DataFrame:
        """``light`` makes rows of packed raters, ``heavy`` of asked users."""
        some = self.users.where(pick("user"))
        if not isinstance(self.y.schema["user"].dataType, IntegralType):
            return heavy(some)
        met, load = self.sizes
        made = light(blocks.packed(self.bundles, [(lambda x: x["asked"], lambda y: y["listed"])], pick), -(-met // blocks.TASK))
        if load <= graph.HEAVY:
            return made
        loads = self.y.groupBy("user").agg(F.sum(F.ceil(F.col("item_n") / graph.HEAVY)).alias("load"))
        return made.unionByName(heavy(some.join(loads.where(F.col("load") > graph.HEAVY), "user", "left_semi")))

    def pairs(self, asked: DataFrame) -> DataFrame:
        p = recommend.user_pairs(self.y, asked)
        v = (self.users if self.others is None else self.others).withColumnRenamed("user", "v")
        return p.join(v, "v", "left_anti" if self.others is None else "left_semi")

    def nearest(self, k: int) -> DataFrame:
        """(u, v, sim, rank): each asked user's k most similar."""
        names = [F.col("item").alias("u"), F.col("nbr").alias("v"), "sim", "rank"]
        return self.rows(lambda x, n: blocks.nearest(x, n, k, users=True).select(names), lambda asked: recommend.nearest_users(self.pairs(asked).select("u", "v", "sim"), k), lambda c: F.lit(True))

    def drawn(self, budget: private.PrivacyBudget, grid: DataFrame | None, seed: str, pick: Pick) -> DataFrame:
        """``private.user_neighbours`` of a slice of the asked users."""

        def light(x: DataFrame, n: int) -> DataFrame:
            chosen = blocks.drawn(x, n, private.settings(budget, grid), budget.rho, private.FLOOR, seed, "user", users=True)
            return private.noisy_users(chosen, seed)

        def heavy(asked: DataFrame) -> DataFrame:
            pairs = self.world.scratch(materialise(self.pairs(asked), "heavy-pairs"))
            return private.user_neighbours(pairs, private.user_sensitivity(self.y, pairs, asked), budget, seed, grid)

        return self.rows(light, heavy, pick)


def user_slices(r: DataFrame, asked: DataFrame) -> int:
    """Slices of asked users, by what they and all others rated in common."""
    a = asked.select("user", F.lit(True).alias("asked"))
    n = r.join(a, "user", "left").groupBy("item").agg((F.count("*") * F.count_if("asked")).alias("n")).agg(F.sum("n")).first()[0]
    return max(1, -(-(n or 0) // SLICE_USER_MEETINGS))


def layered(spark: SparkSession, sf_dir: str) -> World:
    return World(ratings.layered(spark, sf_dir), K_LAYERED)


def cold(spark: SparkSession, sf_dir: str, k: int = K_DENSE, r: DataFrame | None = None, src: str = "src", tgt: str = "tgt") -> tuple[World, DataFrame, DataFrame]:
    """The cold-start world of the dense view, its test users and hidden ratings. Ratings are written before the split, which reads them twice."""
    r = materialise((ratings.dense(spark, sf_dir) if r is None else r).drop("ts"), "dense")
    out = parted(evaluate.cold_start(r, tgt), k, src, tgt)
    release(r)
    return out


def sparse(r: DataFrame, aux: int, k: int = K_DENSE) -> tuple[World, DataFrame, DataFrame]:
    """As ``cold``, with ``aux`` target ratings of each test user left visible."""
    return parted(evaluate.sparse(r, aux), k)


def parted(split: DataFrame, k: int, src: str = "src", tgt: str = "tgt") -> tuple[World, DataFrame, DataFrame]:
    split = materialise(split.drop("ts"), "split")
    hidden = split.where("part = 'hidden'")
    w = World(split.where("part <> 'hidden'").drop("part"), k, src, tgt, staged=True, kept=True)
    users = materialise(hidden.select("user").distinct(), "test-users")
    w.__dict__ |= {"split": split, "users": users}  # so that they are released with the others
    return w, users, hidden
