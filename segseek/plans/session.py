"""A query session: hits, browsing, learning, locating, judging, under the three training strategies."""

from __future__ import annotations

import functools
import math
from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from segseek.operators import capture, clskb, hits, metrics, navkb, sitegraph, walk
from segseek.sources import star
from segseek.sources.readers import stored


@dataclass(frozen=True)
class SessionConfig:
    """top_share is J, min_confidence the threshold; neither has a published value, nor has the page cap. max_sites: the
    sites of the least ids that are searched, or None for all."""

    top_share: float = 0.5
    min_confidence: float = 0.5
    page_cap: int = 10
    agg: str = "max"
    oov: str = "smooth"
    ties: str = "rank"
    stem: str = "suffix"
    term_count: str = "tokens"
    negative_scope: str = "all_other"
    candidate_scope: str = "page"
    mode: str = "both"
    engine: str = "superstep"
    max_sites: int | None = None
    level_cap: int | None = None
    value_mode: str = "typed"
    alphabet: str = "ascii"

    def lexing(self) -> dict[str, str]:
        return {"value_mode": self.value_mode, "alphabet": self.alphabet}


@dataclass
class World:
    """What there is to be searched: hits (site, rank), elements, truth (site, page_id, element_id, level, k), roots. of_pages
    and of_sites make the elements of some pages or sites, where there is no table of all (elements is None then)."""

    hits: DataFrame
    elements: DataFrame | None
    truth: DataFrame
    roots: DataFrame
    of_pages: Callable[[DataFrame], DataFrame] | None = None
    of_sites: Callable[[DataFrame], DataFrame] | None = None

    def pages(self, asked: DataFrame) -> DataFrame:
        """Elements of some pages (site, page_id)."""
        return self.of_pages(asked) if self.of_pages else self.elements.join(asked, ["site", "page_id"], "left_semi")

    def of(self, sites: DataFrame) -> World:
        """Only these sites; ranks come from sites if it has them."""
        only = lambda df: df.join(sites.select("site"), "site", "left_semi")
        ranked_anew = sites.select("site", "rank") if "rank" in sites.columns else only(self.hits)
        return World(ranked_anew, only(self.elements), only(self.truth), only(self.roots))


def ranked(sites: DataFrame) -> DataFrame:
    """(site, rank): places in the order of ids, counted within ranges of ids, so no task reads them all."""
    parts = stored(sites.repartitionByRange("site").select("site", F.spark_partition_id().alias("_p")))
    before = F.coalesce(F.sum("n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))  # a row for each range
    starts = parts.groupBy("_p").agg(F.count(F.lit(1)).alias("n")).select("_p", before.alias("_before"))
    within = F.row_number().over(Window.partitionBy("_p").orderBy("site"))
    return parts.withColumn("_r", within).join(F.broadcast(starts), "_p").select("site", (F.col("_before") + F.col("_r")).alias("rank"))


def star_world(spark: SparkSession, sf_dir: str, cfg: SessionConfig = SessionConfig(), clean: bool = False, target: str = "qr1", whole: bool = True) -> World:
    """F-star with all customers as hits, or the first max_sites. target: qr1 (price tables), qr2 (shipping lists of returned
    lines) or qr3 (paragraphs about promotional parts of finished orders). Without whole, elements are made for the pages and
    sites asked for only: see compared()."""
    made = star.star(spark, sf_dir, clean, whole)
    places = stored(lambda: ranked(made.sites), f"star-hits-{clean}-{sf_dir}", spark)
    truth = {"qr1": made.truth, "qr2": made.returned, "qr3": made.promoted}[target]
    world = World(places, made.elements, truth, places.select("site", (F.col("site") * 4).alias("page_id")), made.of_pages, made.of_sites)
    if not whole and cfg.max_sites is not None:
        raise ValueError("a world without a table of elements is searched as a whole")
    return world if cfg.max_sites is None else world.of(places.filter(F.col("rank") <= cfg.max_sites))


def searched_world(spark: SparkSession, sf_dir: str, keywords: str, k: int = 100, target: str = "qr1", cfg: SessionConfig = SessionConfig()) -> World:
    """F-star's sites that a keyword search finds, the k best by BM25 over what their root and order pages are described by:
    the whole way from keywords through ranked hits and entrances to a session."""
    whole = star_world(spark, sf_dir, cfg, target=target)
    name = f"star-postings-{sf_dir}"
    postings = stored(lambda: hits.collected(whole.elements.filter("page_id % 4 <> 2"), "site"), name, spark)
    n, mean = hits.sizes(postings)
    found = hits.search(postings, hits.analysed(spark, {1: keywords}, "none"), n, mean, k=k)
    return whole.of(stored(found.select(F.col("doc").alias("site"), "rank")))


@dataclass
class Knowledge:
    """The two bases; both are additive, so learning more is a union and a sum."""

    nav: DataFrame
    cls: DataFrame

    def plus(self, more: Knowledge) -> Knowledge:
        return Knowledge(navkb.accumulate(_empty_script(more.nav), self.nav.unionByName(more.nav)), clskb.merged(self.cls, more.cls))


def _empty_script(nav: DataFrame) -> DataFrame:
    return nav.select("term", F.col("weight").alias("w")).limit(0)


def learn(world: World, sites: DataFrame, cfg: SessionConfig, name: str | None = None) -> Knowledge:
    """Browse the sites and learn from those where a segment was marked. What was learnt under a name (of the world and its
    training sites) with equal settings before is read again."""
    if name is not None:
        spark, key = world.hits.sparkSession, f"{name}-{cfg.term_count}-{cfg.stem}-{cfg.negative_scope}-{cfg.value_mode}-{cfg.alphabet}"
        made: list[Knowledge] = []
        new = lambda: made[0] if made else made.append(learn(world, sites, cfg)) or made[0]
        return Knowledge(stored(lambda: new().nav, f"nav-{key}", spark), stored(lambda: new().cls, f"cls-{key}", spark))
    part = world.of(sites)
    part = replace(part, elements=stored(part.elements), truth=stored(part.truth))
    steps = stored(capture.browse(part.elements, part.truth))
    script = capture.extend(steps, part.elements)
    nav = navkb.accumulate(navkb.term_weights(navkb.component_weights(script), cfg.term_count, cfg.stem))
    marks = steps.filter("i = d").select("site", "page_id", "element_id")
    cls = clskb.counts(clskb.samples(part.elements, marks, cfg.negative_scope), **cfg.lexing())
    return Knowledge(stored(nav), stored(cls))


@dataclass
class Variant:
    """One way to search a world: labels of its rows, sites to browse, what is true, and settings."""

    labels: dict[str, str | int]
    training: DataFrame
    truth: DataFrame
    cfg: SessionConfig


def learn_many(world: World, variants: list[Variant]) -> tuple[Knowledge, list[int], DataFrame]:
    """(knowledge with a column base, the base of each variant, (base, site) of the browsed sites). Each site is browsed once for
    each truth, whatever the number of bases it is part of; variants with the same training and truth share a base."""
    cfg, spark = variants[0].cfg, world.hits.sparkSession
    bases: list[Variant] = []
    of = []
    for v in variants:
        same = [i for i, b in enumerate(bases) if b.training is v.training and b.truth is v.truth]
        of.append(same[0] if same else len(bases))
        if not same:
            bases.append(v)
    members = stored(functools.reduce(DataFrame.unionByName, [b.training.select(F.lit(i).alias("base"), "site") for i, b in enumerate(bases)]), None, spark)
    sites = members.select("site").distinct()
    part = stored(world.of_sites(sites) if world.of_sites else world.elements.join(sites, "site", "left_semi"))
    nav, cls = [], []
    for truth in {id(b.truth): b.truth for b in bases}.values():
        mine = members.filter(F.col("base").isin([i for i, b in enumerate(bases) if b.truth is truth]))
        steps = stored(capture.browse(part, stored(truth.join(mine, "site", "left_semi"))))
        script = navkb.term_weights(navkb.component_weights(capture.extend(steps, part)), cfg.term_count, cfg.stem)
        nav.append(navkb.accumulate(script.join(mine, "site"), by=("base",)))
        found = clskb.samples(part, steps.filter("i = d").select("site", "page_id", "element_id"), cfg.negative_scope).join(mine, "site")
        counted = clskb.counts(found.withColumn("label", F.struct("base", "label")), **cfg.lexing())
        cls.append(counted.select("class.base", "feature", F.col("class.label").alias("class"), "n"))
    one = lambda frames: stored(functools.reduce(DataFrame.unionByName, frames))
    return Knowledge(one(nav), one(cls)), of, members


def compared(world: World, variants: list[Variant]) -> DataFrame:
    """Judged results of all variants, with the columns of their labels: run_split() of each, but every page is made and scanned
    once for all of them, and only if one of their walks comes near it. Variants differ in labels, training, truth, mode (none
    of exhaustive) and oov only."""
    cfg = variants[0].cfg
    if any(replace(v.cfg, mode=cfg.mode, oov=cfg.oov) != cfg for v in variants) or any(v.cfg.mode == "exhaustive" for v in variants) or cfg.level_cap is not None or cfg.candidate_scope != "page" or cfg.engine != "superstep":
        raise ValueError("variants may differ in mode and oov; they take no exhaustive mode, level cap, surviving scope or other engine")
    spark = world.hits.sparkSession
    known, base, members = learn_many(world, variants)
    nav = stored(navkb.top_share(known.nav, cfg.top_share, cfg.ties, by=("base",)))
    limit = math.log(cfg.min_confidence / (1 - cfg.min_confidence))
    walks = []
    for mode in dict.fromkeys(v.cfg.mode for v in variants):
        mine = [i for i, v in enumerate(variants) if v.cfg.mode == mode]
        guided = mode in ("both", "nav_only", "links_only")
        each = F.explode(F.array(*[F.struct(F.lit(i).alias("v"), F.lit(base[i]).alias("base")) for i in mine])).alias("x")
        one_of = lambda rows: rows.withColumn("site", F.struct("site", "v"))

        def odds(elements, kind, text, mine=mine):
            keys = ["site", "page_id", "element_id", "lft", "rgt"]
            made = clskb.odds_of(elements.filter(F.col("kind") == kind), known.cls, keys, [(base[i], variants[i].cfg.oov) for i in mine], text, **cfg.lexing())
            paired = F.explode(F.arrays_zip(F.array(*[F.lit(i) for i in mine]).alias("v"), F.col("odds").alias("odds"))).alias("x")
            return one_of(made.select(*keys, paired).select(*keys, "x.v", "x.odds").filter(F.col("odds") > limit))

        def facts_of(asked, mode=mode, guided=guided, each=each, odds=odds):
            asked = asked.select("site.site", "page_id").distinct()
            elements = stored(world.pages(asked))
            if guided:
                weights = stored(navkb.element_weights(elements, nav, cfg.agg, cfg.stem, surviving=True, by=("base",)))
                tested = weights.filter("kind = 'segment'").select("site", "page_id").distinct()
                pairs = F.broadcast(spark.createDataFrame([(i, base[i]) for i in range(len(variants)) if variants[i].cfg.mode == mode], "v int, base int"))  # a row for each variant
                weights = one_of(weights.join(pairs, "base").drop("base"))
                candidates = elements.join(tested, ["site", "page_id"], "left_semi")
            else:
                weights = one_of(elements.select("site", "page_id", "element_id", "kind", "lft", "rgt", "dst_page", F.lit(0.0).alias("w"), each).select("*", "x.v").drop("x"))
                candidates = elements
            answers = None if mode == "nav_only" else clskb.page_answers(odds(candidates, "segment", "content"), cfg.min_confidence)
            links = odds(elements, "link", "description").drop("lft", "rgt") if mode == "bayes_only" else None
            return walk.page_facts(weights, answers, mode, links, limit)

        roots = world.roots.select("site", "page_id", each).select("site", "page_id", "x.v", "x.base").join(members, ["site", "base"], "left_anti")
        roots = stored(one_of(roots.repartition("site", "v")).select("site", "page_id"))
        walks.append(walk.locate_ahead(roots, facts_of, walk.WalkConfig(mode, cfg.page_cap)))
    found = functools.reduce(DataFrame.unionByName, walks).select("site.site", "site.v", "outcome", "page_id", "element_id", "confidence", "visited")
    out = []
    for truth in {id(v.truth): v.truth for v in variants}.values():
        rows = found.filter(F.col("v").isin([i for i, v in enumerate(variants) if v.truth is truth]))
        out.append(metrics.verdicts(rows, truth))
    of_v = lambda name: F.element_at(F.array(*[F.lit(v.labels[name]) for v in variants]), F.col("v") + 1).alias(name)
    every = functools.reduce(DataFrame.unionByName, out)
    return every.select(*[of_v(k) for k in variants[0].labels], *[c for c in every.columns if c != "v"])


def scored(elements: DataFrame, known: Knowledge, cfg: SessionConfig, kind: str = "segment", text: str = "content") -> DataFrame:
    """(site, page_id, element_id, lft, rgt, odds)"""
    keys = ["site", "page_id", "element_id", "lft", "rgt"]
    return clskb.odds(elements.filter(F.col("kind") == kind), known.cls, keys, text=text, oov=cfg.oov, **cfg.lexing())


def facts(world: World, known: Knowledge, cfg: SessionConfig) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(page facts, answers, weights) of the world's pages. Where only surviving elements are ever chosen, weights holds those
    alone, and only pages that have a surviving segment are scored."""
    guided = cfg.mode in ("both", "nav_only", "links_only")
    nav = navkb.top_share(known.nav, cfg.top_share, cfg.ties)
    weights = navkb.element_weights(world.elements, nav, cfg.agg, cfg.stem, surviving=guided)
    candidates = world.elements
    if guided:
        weights = stored(weights)
        tested = weights.filter("kind = 'segment'").select("site", "page_id").distinct()
        candidates = candidates.join(tested, ["site", "page_id"], "left_semi")
    odds = scored(candidates, known, cfg)
    if cfg.candidate_scope == "surviving":
        odds = odds.join(weights.filter("w > 0").select("site", "page_id", "element_id"), ["site", "page_id", "element_id"], "left_semi")
    answers = clskb.page_answers(odds, cfg.min_confidence)
    link_odds = scored(world.elements, known, cfg, "link", "description").drop("lft", "rgt") if cfg.mode == "bayes_only" else None
    limit = math.log(cfg.min_confidence / (1 - cfg.min_confidence))
    mode = "both" if cfg.mode == "exhaustive" else cfg.mode
    return walk.page_facts(weights, answers, mode, link_odds, limit), answers, weights


def within_levels(world: World, cap: int) -> World:
    """The world without pages deeper than a level, and without links to them."""
    edges = world.elements.filter("kind = 'link'").select("site", F.col("page_id").alias("src_page"), F.col("element_id").alias("link_id"), "dst_page")
    near = stored(sitegraph.levels(edges, world.roots, cap).select("site", "page_id"))
    kept = world.elements.join(near, ["site", "page_id"], "left_semi")
    links = kept.filter("kind = 'link'").join(near.select("site", F.col("page_id").alias("dst_page")), ["site", "dst_page"], "left_semi")
    return replace(world, elements=stored(kept.filter("kind <> 'link'").unionByName(links)))


def locate(world: World, known: Knowledge, cfg: SessionConfig) -> DataFrame:
    if cfg.level_cap is not None:
        world = within_levels(world, cfg.level_cap)
    made, answers, _ = facts(world, known, cfg)
    if cfg.mode == "exhaustive":
        return walk.exhaustive(world.roots, answers, world.elements)
    return walk.locate(world.roots, made.checkpoint(), walk.WalkConfig(cfg.mode, cfg.page_cap, cfg.engine))


def locate_lazily(world: World, known: Knowledge, cfg: SessionConfig, elements_of: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """locate(), but elements are made and scored only for the pages that a round of the walk visits.

    elements_of: from pages (site, page_id) to their elements, such as a parse of the raw pages that join them; the world's
    own elements if none is given.
    """
    if cfg.mode == "exhaustive":
        raise ValueError("the exhaustive mode reads every page")
    read = elements_of or (lambda pages: world.elements.join(pages, ["site", "page_id"], "left_semi"))
    return walk.locate(world.roots, lambda pages: facts(replace(world, elements=read(pages)), known, cfg)[0], walk.WalkConfig(cfg.mode, cfg.page_cap, cfg.engine))


def sequential(places: DataFrame, n: int) -> DataFrame:
    return places.filter(F.col("rank") <= n).select("site")


def random(places: DataFrame, n: int, seed: int = 7) -> DataFrame:
    """n sites by the least hashes of seed and site: the same in every engine and run."""
    return places.orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("site").cast("string"))), "site").limit(n).select("site")


def run_split(world: World, training: DataFrame, cfg: SessionConfig, name: str | None = None) -> DataFrame:
    """Judged results of the sites that were not browsed, after learning from those that were."""
    rest = world.of(world.hits.join(training, "site", "left_anti"))
    return metrics.verdicts(locate(rest, learn(world, training, cfg, name), cfg), world.truth)


@dataclass(frozen=True)
class StopRule:
    """browses: sites browsed at most. accuracy: stop when the share of right results reaches it, after least_seen sites."""

    browses: int = 10
    accuracy: float | None = None
    least_seen: int = 10


def interleaved(world: World, cfg: SessionConfig, start: int = 3, stop: StopRule = StopRule(), window: int = 16) -> tuple[DataFrame, list[int]]:
    """(judged results, browsed sites). Sites are processed in windows with the knowledge in force; what comes before the
    first wrong result of a window equals site-by-site processing, as knowledge changes at wrong results only. The
    wrong site is browsed, and the rest of its window is processed again. Only ranks and counts reach the driver.
    """
    spark = world.hits.sparkSession
    first = world.hits.filter(F.col("rank") <= start)
    browsed = [r["site"] for r in first.select("site").collect()]  # at most stop.browses ids ever
    known = learn(world, first.select("site"), cfg)
    done, at, right, seen = None, start, 0, 0
    last = world.hits.agg(F.max("rank")).first()[0] or 0
    while at < last:
        training = len(browsed) < stop.browses and not (stop.accuracy is not None and seen >= stop.least_seen and right >= stop.accuracy * seen)
        upto = min(at + window, last) if training else last
        part = world.of(world.hits.filter((F.col("rank") > at) & (F.col("rank") <= upto)))
        judged = metrics.verdicts(locate(part, known, cfg), world.truth).join(world.hits, "site").checkpoint()
        wrong = judged.filter("verdict in ('WF', 'WN')").orderBy("rank").select("rank", "site").first() if training else None
        good = judged if wrong is None else judged.filter(F.col("rank") < wrong["rank"])
        done = good if done is None else done.unionByName(good)
        n = (upto if wrong is None else wrong["rank"] - 1) - at
        right, seen = right + n, seen + n
        if wrong is None:
            at, window = upto, window * 2
            continue
        browsed.append(wrong["site"])
        seen += 1
        more = learn(world, spark.createDataFrame([(wrong["site"],)], "site long"), cfg)
        known = known.plus(more)
        known = Knowledge(known.nav.checkpoint(), known.cls.checkpoint())
        at = wrong["rank"]
    return done.drop("rank") if done is not None else metrics.verdicts(locate(world.of(world.hits.limit(0)), known, cfg), world.truth), browsed


def present(results: DataFrame, elements: DataFrame) -> DataFrame:
    """(site, title, page_id, segment) of the found segments: never the whole page beside them."""
    keys = ["site", "page_id"]
    title = elements.filter("element_id = 0").select(*keys, F.col("description").alias("title"))
    text = elements.select(*keys, "element_id", F.col("content").alias("segment"))
    return results.filter("outcome = 'Found'").join(text, [*keys, "element_id"]).join(title, keys).select("site", "title", "page_id", "segment")


def modes(world: World, training: DataFrame, cfg: SessionConfig, names: tuple[str, ...] = ("both", "bayes_only", "nav_only"), learnt: str | None = None) -> DataFrame:
    """Judged results of several modes with one training set, with a column mode."""
    out = None
    columns = ["site", "outcome", "page_id", "element_id", "visited", "level", "verdict"]
    for name in names:
        judged = run_split(world, training, replace(cfg, mode=name), learnt).select(F.lit(name).alias("mode"), *columns)
        out = judged if out is None else out.unionByName(judged)
    return out
