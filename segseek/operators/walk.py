"""Locating the answering segment of each site, all sites in lockstep.

A page's choices don't change while a site is walked, so they are compiled once: its agenda lists links and at most one
TEST in the order in which they would be chosen. The walk is then a stack machine over small rows: the next decisive
entry is a TEST whose page has an answer (stop) or a LINK to a page that was not visited while the cap allows it (visit).
"""

from __future__ import annotations

import functools
from collections.abc import Callable
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segseek.sources.readers import stored

OP = "struct<t:int,dst:bigint,el:int,odds:double>"
TEST, LINK = 0, 1
MODES = ("both", "bayes_only", "nav_only", "bfs", "dfs", "links_only", "segments_only")


@dataclass(frozen=True)
class WalkConfig:
    """page_cap: pages that may be visited, or None. A cap on levels cuts the world before the walk: session.within_levels()."""

    mode: str = "both"
    page_cap: int | None = 10
    engine: str = "superstep"
    checkpoint_rounds: int = 4


def page_facts(weights: DataFrame, answers: DataFrame, mode: str = "both", link_odds: DataFrame | None = None, threshold_odds: float = 0.0) -> DataFrame:
    """(site, page_id, agenda). weights: elements with w; answers: (site, page_id, el, odds); link_odds: (site, page_id,
    element_id, odds) of anchors, for bayes_only."""
    keys = ["site", "page_id"]
    segments, links = weights.filter("kind = 'segment'"), weights.filter("kind = 'link' and dst_page is not null")
    best = segments.filter("w > 0").groupBy(*keys).agg(F.max(F.round("w", 9)).alias("seg"), F.min(F.struct((-F.round("w", 9)).alias("s"), "element_id")).alias("b"))
    none, everything = F.lit(None).cast("int"), F.lit(-1.0e300)
    pages = weights.select(*keys).distinct()
    if mode in ("both", "links_only", "nav_only"):
        links = links.filter("w > 0")
        rank = -F.round("w", 9)
        tests = best.select(*keys, F.col("b.element_id").alias("top"), (-F.col("seg")).alias("r"))
        if mode == "links_only":
            tests = best.select(*keys, F.col("b.element_id").alias("top"), F.lit(1.0).alias("r"))
    elif mode == "bayes_only":
        links = links.join(link_odds, [*keys, "element_id"]).filter(F.col("odds") > threshold_odds)
        rank = -F.round("odds", 9)
        tests = pages.select(*keys, none.alias("top"), everything.alias("r"))
    else:
        rank = F.lit(0.0)
        links = links.filter(F.lit(mode != "segments_only"))
        tests = pages.select(*keys, none.alias("top"), everything.alias("r"))
    if mode == "nav_only":
        tests = tests.withColumn("el", F.col("top")).withColumn("odds", F.lit(0.0))
    else:
        tests = tests.join(answers, keys, "left")
    ops = links.select(*keys, F.struct(rank.alias("r"), F.lit(LINK).alias("t"), F.col("element_id").alias("n"), F.col("dst_page").alias("dst"), none.alias("el"), F.lit(None).cast("double").alias("odds")).alias("op"))
    ops = ops.unionByName(tests.select(*keys, F.struct("r", F.lit(TEST).alias("t"), F.lit(-1).alias("n"), F.col("page_id").alias("dst"), F.col("el").cast("int").alias("el"), F.col("odds").cast("double").alias("odds")).alias("op")))
    agenda = F.transform(F.array_sort(F.collect_list("op")), lambda o: F.struct(o.t.alias("t"), o.dst.alias("dst"), o.el.alias("el"), o.odds.alias("odds")))
    return ops.groupBy(*keys).agg(agenda.cast(f"array<{OP}>").alias("agenda"))


def decisive(x: Column, visited: Column, cap: int | None) -> Column:
    room = F.lit(True) if cap is None else F.size(visited) < cap
    return ((x.t == TEST) & x.el.isNotNull()) | ((x.t == LINK) & ~F.array_contains(visited, x.dst) & room)


def locate(roots: DataFrame, facts: DataFrame | Callable[[DataFrame], DataFrame], cfg: WalkConfig = WalkConfig()) -> DataFrame:
    """(site, outcome, page_id, element_id, confidence, visited, trail). roots: (site, page_id); facts: page_facts(), or for
    the lazy way a function from pages (site, page_id) to their page_facts(), which each round calls with the pages that it
    visits; only the superstep engine takes one."""
    if callable(facts) and cfg.engine != "superstep":
        raise ValueError("pages are read lazily by the superstep engine only")
    if cfg.engine == "grouped":
        return grouped(roots, facts, cfg)
    if cfg.engine == "recursive":
        return recursive(roots, facts, cfg)
    start = F.array(F.struct(F.lit(LINK).alias("t"), F.col("page_id").alias("dst"), F.lit(None).cast("int").alias("el"), F.lit(None).cast("double").alias("odds"))).cast(f"array<{OP}>")
    state = roots.select("site", start.alias("stack"), F.array().cast("array<bigint>").alias("visited"))
    state = advanced(state, cfg.page_cap)
    while True:
        # several rounds make one plan: a site whose walk has ended passes through them unchanged
        for _ in range(1 if callable(facts) else cfg.checkpoint_rounds):
            here = facts(state.filter("op.t = 1").select("site", F.col("op.dst").alias("page_id"))) if callable(facts) else facts
            state = advanced(visited_next(state, here, cfg), cfg.page_cap)
        state = stored(state)
        if state.filter("op.t = 1").isEmpty():
            return results(state)


def advanced(state: DataFrame, cap: int | None) -> DataFrame:
    """state with op, the next decisive entry, taken from the stack with all before it; op stays where the walk has ended."""
    flags = F.transform("stack", lambda x: decisive(x, F.col("visited"), cap))
    at = F.array_position(flags, True).cast("int")
    ended = F.col("op.t") == TEST if "op" in state.columns else F.lit(False)
    next_op = F.when(F.col("at") > 0, F.element_at("stack", F.greatest("at", F.lit(1))))
    return state.withColumn("at", F.when(ended, 0).otherwise(at)).select(
        "site", "visited", (F.when(ended, F.col("op")).otherwise(next_op) if "op" in state.columns else next_op).alias("op"),
        F.when(F.col("at") > 0, F.slice("stack", F.col("at") + 1, F.size("stack"))).otherwise(F.array().cast(f"array<{OP}>")).alias("stack"),
    )


def locate_ahead(roots: DataFrame, facts: Callable[[DataFrame], DataFrame], cfg: WalkConfig = WalkConfig()) -> DataFrame:
    """locate() with facts for the pages that come next only, for pages that are costly to make: each time those that a walk
    would visit first of what is on its stack are asked for, as many as one plan has rounds. Walks that have ended take no
    more part. site may be a struct, so that several walks over one site go on side by side."""
    state = advanced(roots.select("site", F.array(F.struct(F.lit(LINK).alias("t"), F.col("page_id").alias("dst"), F.lit(None).cast("int").alias("el"), F.lit(None).cast("double").alias("odds"))).cast(f"array<{OP}>").alias("stack"), F.array().cast("array<bigint>").alias("visited")), cfg.page_cap)
    held, done = None, []
    while True:
        room = F.lit(cfg.checkpoint_rounds) if cfg.page_cap is None else F.least(F.lit(cfg.checkpoint_rounds), F.lit(cfg.page_cap) - F.size("visited"))
        ahead = F.filter(F.concat(F.array("op"), "stack"), lambda x: (x.t == LINK) & ~F.array_contains(F.col("visited"), x.dst))
        ahead = F.slice(F.array_distinct(F.transform(ahead, lambda x: x.dst)), 1, room)
        want = state.filter("op.t = 1").select("site", F.explode(ahead).alias("page_id"))
        want = stored(roots.select("site", "page_id") if held is None else want.join(held.select("site", "page_id"), ["site", "page_id"], "left_anti"))
        if held is None or not want.isEmpty():
            new = want.join(facts(want), ["site", "page_id"], "left").select("site", "page_id", F.coalesce("agenda", F.array().cast(f"array<{OP}>")).alias("agenda"))
            new = stored(new)
            held = new if held is None else held.unionByName(new)
        for _ in range(1 if not done else cfg.checkpoint_rounds):  # the root alone is known at first
            state = _visited_if_held(state, held, cfg)
        state = stored(state)
        done.append(state.filter("op is null or op.t = 0"))
        state = state.filter("op.t = 1")
        if state.isEmpty():
            return results(functools.reduce(DataFrame.unionByName, done))


def _visited_if_held(state: DataFrame, held: DataFrame, cfg: WalkConfig) -> DataFrame:
    """visited_next() and advanced() where the facts of op's page are held; other walks wait."""
    here = state.withColumn("page_id", F.when(F.col("op.t") == LINK, F.col("op.dst")).otherwise(-1)).join(held, ["site", "page_id"], "left")
    go = (F.col("page_id") != -1) & F.col("agenda").isNotNull()
    new = F.concat("stack", "agenda") if cfg.mode == "bfs" else F.concat("agenda", "stack")
    here = here.select("site", "op", go.alias("go"), F.when(go, new).otherwise(F.col("stack")).alias("stack"), F.when(go, F.concat("visited", F.array("page_id"))).otherwise(F.col("visited")).alias("visited"))
    at = F.array_position(F.transform("stack", lambda x: decisive(x, F.col("visited"), cfg.page_cap)), True).cast("int")
    here = here.withColumn("at", F.when(F.col("go"), at).otherwise(-1))
    return here.select(
        "site", "visited", F.when(~F.col("go"), F.col("op")).when(F.col("at") > 0, F.element_at("stack", F.greatest("at", F.lit(1)))).alias("op"),
        F.when(~F.col("go"), F.col("stack")).when(F.col("at") > 0, F.slice("stack", F.greatest(F.col("at"), F.lit(0)) + 1, F.size("stack"))).otherwise(F.array().cast(f"array<{OP}>")).alias("stack"),
    )


def visited_next(state: DataFrame, facts: DataFrame, cfg: WalkConfig) -> DataFrame:
    """The pages of op visited and their agendas put on the stack (or behind it, for breadth first). Sites whose walk has
    ended keep keys of their own, so they do not meet in one task."""
    going = F.coalesce(F.col("op.t") == LINK, F.lit(False))
    here = state.select("site", F.coalesce("op.dst", F.lit(-1)).alias("page_id"), "visited", "stack", "op", going.alias("going"))
    agenda = F.coalesce("agenda", F.array().cast(f"array<{OP}>"))
    new = F.concat("stack", agenda) if cfg.mode == "bfs" else F.concat(agenda, "stack")
    none = F.array().cast(f"array<{OP}>")
    return here.join(facts, ["site", "page_id"], "left").select(
        "site", F.when(F.col("going"), new).otherwise(none).alias("stack"),
        F.when(F.col("going"), F.concat("visited", F.array("page_id"))).otherwise(F.col("visited")).alias("visited"), F.when(~F.col("going"), F.col("op")).alias("op"),
    )


def results(done: DataFrame) -> DataFrame:
    found = F.col("op").isNotNull()
    return done.select(
        "site", F.when(found, "Found").otherwise("Not Found").alias("outcome"), F.col("op.dst").alias("page_id"), F.col("op.el").alias("element_id"),
        (1 / (1 + F.exp(-F.col("op.odds")))).alias("confidence"), F.size("visited").alias("visited"), F.col("visited").alias("trail"),
    )


def grouped(roots: DataFrame, facts: DataFrame, cfg: WalkConfig) -> DataFrame:
    """The same in one Arrow group a site: plain reference code for sites of moderate size."""
    cap = cfg.page_cap if cfg.page_cap is not None else 2**31
    rows = roots.select("site", F.col("page_id").alias("root")).join(facts, "site", "left").select("site", "root", "page_id", "agenda")

    def walk(pdf: pd.DataFrame) -> pd.DataFrame:
        agendas = {p: list(a) for p, a in zip(pdf["page_id"], pdf["agenda"], strict=True) if a is not None}
        stack, visited, hit = [{"t": LINK, "dst": pdf["root"].iloc[0]}], [], None
        while stack and hit is None:
            op = stack.pop(0)
            if op["t"] == TEST:
                hit = op if op["el"] is not None else None
            elif op["dst"] not in visited and len(visited) < cap:
                visited.append(op["dst"])
                new = agendas.get(op["dst"], [])
                stack = stack + new if cfg.mode == "bfs" else new + stack
        return pd.DataFrame([{"site": pdf["site"].iloc[0], "dst": hit and hit["dst"], "el": hit and hit["el"], "odds": hit and hit["odds"], "visited": visited}])

    made = rows.groupBy("site").applyInPandas(walk, "site long, dst long, el int, odds double, visited array<long>")
    op = F.when(F.col("el").isNotNull(), F.struct("dst", "el", "odds"))
    return results(made.select("site", op.alias("op"), "visited"))


def recursive(roots: DataFrame, facts: DataFrame, cfg: WalkConfig) -> DataFrame:
    """The same as one recursive query. A round visits a page of each site, so page_cap bounds the rounds; the query itself lifts
    the bounds on rounds and rows that a session sets, which would end a walk of many sites or pages with an error."""
    spark = roots.sparkSession
    roots.createOrReplaceTempView("walk_roots")
    facts.createOrReplaceTempView("walk_facts")
    cap = cfg.page_cap if cfg.page_cap is not None else 2**31 - 1
    new = "concat(rest, coalesce(agenda, cast(array() as array<OP>)))" if cfg.mode == "bfs" else "concat(coalesce(agenda, cast(array() as array<OP>)), rest)"
    pick = "array_position(transform(STACK, x -> (x.t = 0 and x.el is not null) or (x.t = 1 and not array_contains(VISITED, x.dst) and size(VISITED) < CAP)), true)"
    text = f"""
    WITH RECURSIVE walk(site, stack, visited) MAX RECURSION LEVEL {min(cap, 2**31 - 3) + 2} AS (
      SELECT site, cast(array(named_struct('t', 1, 'dst', page_id, 'el', cast(null as int), 'odds', cast(null as double))) as array<OP>), cast(array() as array<bigint>) FROM walk_roots
      UNION ALL
      SELECT s.site, {new}, concat(visited, array(dst)) FROM (
        SELECT site, visited, element_at(stack, cast(at as int)).dst AS dst, slice(stack, cast(at as int) + 1, size(stack)) AS rest
        FROM (SELECT *, {pick.replace('STACK', 'stack').replace('VISITED', 'visited')} AS at FROM walk) WHERE at > 0 AND element_at(stack, cast(greatest(at, 1) as int)).t = 1) s
      LEFT JOIN walk_facts f ON f.site = s.site AND f.page_id = s.dst)
    SELECT site, stack, visited FROM walk LIMIT ALL""".replace("OP>", f"{OP}>").replace("CAP", str(cap))
    last = Window.partitionBy("site").orderBy(F.desc(F.size("visited")))
    end = spark.sql(text).withColumn("_r", F.row_number().over(last)).filter("_r = 1").drop("_r")
    return results(advanced(end, cfg.page_cap))


def exhaustive(roots: DataFrame, answers: DataFrame, pages: DataFrame) -> DataFrame:
    """No walk: the best answer of all pages of the site; every page counts as visited."""
    best = F.min(F.struct((-F.round("odds", 9)).alias("s"), "page_id", "el", "odds")).alias("b")
    found = answers.groupBy("site").agg(best)
    n = pages.groupBy("site").agg(F.countDistinct("page_id").cast("int").alias("visited"))
    rows = roots.select("site").join(n, "site", "left").join(found, "site", "left")
    return rows.select(
        "site", F.when(F.col("b").isNotNull(), "Found").otherwise("Not Found").alias("outcome"), F.col("b.page_id").alias("page_id"), F.col("b.el").alias("element_id"),
        (1 / (1 + F.exp(-F.col("b.odds")))).alias("confidence"), F.coalesce("visited", F.lit(0)).alias("visited"),
    )

