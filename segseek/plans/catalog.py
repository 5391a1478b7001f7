"""The registered queries of the engine and their SQL twins."""

from __future__ import annotations

import functools
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segseek.functions import lexer
from segseek.operators import capture, clskb, hits, metrics, navkb, segment, sitegraph, walk
from segseek.plans import oracle, relational, session
from segseek.plans.session import SessionConfig
from segseek.sources import readers, star
from segseek.sources.readers import stored

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def register(name: str, f: Callable[[SparkSession, str], DataFrame], sql: str | None) -> None:
    f.__name__ = name
    query(sql)(f)


# --- navigation knowledge on conversations ---------------------------------------------------------------------------

CONV = f"WITH {readers.CONVERSATION_SQL}"
TERMS = f"""{CONV}, script AS (SELECT unnest(t) AS term, w / len(t) AS w FROM (SELECT {lexer.nav_terms_sql('description')} AS t, w FROM weighted)),
nav AS (SELECT term, sum(w) AS weight, count(*) AS n_obs FROM script GROUP BY term)"""


def conv_kb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navkb.accumulate(navkb.term_weights(navkb.component_weights(readers.conversation_components(spark, sf_dir))))


@query(f"{CONV} SELECT site, CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, round(w, 6) AS w FROM weighted")
def q_eq1_conv(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = navkb.component_weights(readers.conversation_components(spark, sf_dir))
    return made.select("site", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), F.round("w", 6).alias("w"))


@query(f"{TERMS} SELECT term, count(*) AS n, round(min(w), 6) AS least, round(max(w), 6) AS most FROM script GROUP BY term")
def q_term_weights(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = navkb.term_weights(navkb.component_weights(readers.conversation_components(spark, sf_dir)))
    return made.groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.round(F.min("w"), 6).alias("least"), F.round(F.max("w"), 6).alias("most"))


@query(f"{TERMS} SELECT term, round(weight, 6) AS weight, n_obs FROM nav")
def q_nav_kb(spark: SparkSession, sf_dir: str) -> DataFrame:
    return conv_kb(spark, sf_dir).withColumn("weight", F.round("weight", 6))


RANKED = "SELECT *, rank() OVER (ORDER BY round(weight, 9) DESC) AS r, row_number() OVER (ORDER BY round(weight, 9) DESC, term) AS rn, percent_rank() OVER (ORDER BY round(weight, 9) DESC) AS pr, count(*) OVER () AS c FROM nav"


@query(f"{TERMS} SELECT term, round(weight, 6) AS weight FROM ({RANKED}) WHERE r <= ceil(0.2 * c)")
def q_nav_kb_top20(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navkb.top_share(conv_kb(spark, sf_dir), 0.2).select("term", F.round("weight", 6).alias("weight"))


@query(f"{TERMS} SELECT 'rank' AS ties, count(*) AS n FROM ({RANKED}) WHERE r <= ceil(0.1 * c) UNION ALL SELECT 'row_number', count(*) FROM ({RANKED}) WHERE rn <= ceil(0.1 * c) UNION ALL SELECT 'percent_rank', count(*) FROM ({RANKED}) WHERE pr < 0.1")
def q_nav_topj_ties(spark: SparkSession, sf_dir: str) -> DataFrame:
    kb, out = conv_kb(spark, sf_dir), None
    for ties in ("rank", "row_number", "percent_rank"):
        part = navkb.top_share(kb, 0.1, ties).agg(F.count(F.lit(1)).alias("n")).select(F.lit(ties).alias("ties"), "n")
        out = part if out is None else out.unionByName(part)
    return out


@query(f"{TERMS} SELECT term, round(weight, 6) AS weight FROM nav WHERE starts_with(term, 'th')")
def q_kb_prefix(spark: SparkSession, sf_dir: str) -> DataFrame:
    return navkb.prefix(conv_kb(spark, sf_dir), "th").select("term", F.round("weight", 6).alias("weight"))


# --- features and the classifier on documents --------------------------------------------------------------------------

FEATS = lexer.features_sql("coalesce(text, '')")
def doc_sql(train: str = "lab", label: str = "quality", feats: str = FEATS) -> str:
    """Twin of the classifier on documents: counts of the labelled rows, scores of every document."""
    return f"""
lab AS (SELECT d.doc_id, text, lang, quality FROM documents d JOIN labels l ON l.doc_id = d.doc_id),
every AS (SELECT d.doc_id, text, l.doc_id IS NULL AS held_out FROM documents d LEFT JOIN (SELECT DISTINCT doc_id FROM labels) l ON l.doc_id = d.doc_id),
tf AS MATERIALIZED (SELECT {label} AS class, f.feature AS feature, count(*) AS n FROM (SELECT {label}, unnest({feats}) AS f FROM {train}) GROUP BY ALL),
mass AS MATERIALIZED (SELECT class, sum(n) AS m, (SELECT count(DISTINCT feature) FROM tf) AS v FROM tf GROUP BY class),
prior AS (SELECT class, m, v, m / sum(m) OVER () AS p FROM mass),
bag AS MATERIALIZED (SELECT doc_id, f.feature AS feature, count(*) AS times FROM (SELECT doc_id, unnest({feats}) AS f FROM every) GROUP BY ALL),
sums AS MATERIALIZED (SELECT b.doc_id, p.class, sum(times * ln((1 + coalesce(n, 0)) / (v + m))) AS s FROM bag b CROSS JOIN prior p LEFT JOIN tf ON tf.feature = b.feature AND tf.class = p.class GROUP BY ALL),
sc AS MATERIALIZED (SELECT e.doc_id, e.held_out, p.class, ln(p.p) + coalesce(s, 0) AS score FROM every e CROSS JOIN prior p LEFT JOIN sums USING (doc_id, class))"""


DOCS = doc_sql()
BEST = "SELECT doc_id, held_out, class FROM (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY round(score, 9) DESC, class) AS r FROM sc) WHERE r = 1"


def labelled(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = readers.table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    marks = readers.table(spark, sf_dir, "labels").select("doc_id", F.col("quality").alias("label"))
    return docs.join(marks, "doc_id")


def doc_model(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Every labelled row, every document with held_out (it has no label, so the base does not know it), and the base."""
    train = labelled(spark, sf_dir)
    known = train.select("doc_id").distinct().withColumn("held_out", F.lit(False))
    docs = readers.table(spark, sf_dir, "documents").select("doc_id", "text", "lang").join(known, "doc_id", "left")
    return train, docs.withColumn("held_out", F.coalesce("held_out", F.lit(True))), clskb.counts(train, "text")


DOC = ["doc_id", "held_out"]


@query(f"SELECT f.ftype AS ftype, count(*) AS n FROM (SELECT unnest({FEATS}) AS f FROM documents) GROUP BY ALL")
def q_feature_types(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = readers.table(spark, sf_dir, "documents").select(F.explode(lexer.lexemes(F.col("text"))).alias("x")).groupBy("x").agg(F.count(F.lit(1)).alias("n"))
    return found.groupBy(lexer.typed(F.col("x"))[0].alias("ftype")).agg(F.sum("n").alias("n"))


@query(f"WITH {DOCS} SELECT feature, CAST(coalesce(sum(n) FILTER (class = 1), 0) AS BIGINT) AS n_pos, CAST(coalesce(sum(n) FILTER (class = 0), 0) AS BIGINT) AS n_neg FROM tf GROUP BY feature")
def q_cls_kb_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clskb.triples(doc_model(spark, sf_dir)[2])


@query(f"WITH {DOCS} SELECT p.class AS class, count(*) AS features, round(sum((1 + coalesce(n, 0)) / (v + m)), 6) AS total FROM (SELECT DISTINCT feature FROM tf) f CROSS JOIN prior p LEFT JOIN tf ON tf.feature = f.feature AND tf.class = p.class GROUP BY p.class")
def q_likelihoods(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = clskb.likelihoods(doc_model(spark, sf_dir)[2])
    return made.groupBy("class").agg(F.count(F.lit(1)).alias("features"), F.round(F.sum("p"), 6).alias("total"))


PRIORS = {
    "mass": f"WITH {DOCS} SELECT class, round(p, 6) AS prior FROM prior",
    "segments": f"WITH {DOCS} SELECT quality AS class, round(count(*) / sum(count(*)) OVER (), 6) AS prior FROM lab GROUP BY quality",
    "uniform": f"WITH {DOCS} SELECT class, round(1.0 / count(*) OVER (), 6) AS prior FROM prior",
}
for _kind, _sql in PRIORS.items():

    def _priors(spark, sf_dir, kind=_kind):
        train, _, kb = doc_model(spark, sf_dir)
        return clskb.priors(kb, kind, train).withColumn("prior", F.round("prior", 6))

    register(f"q_priors_{_kind}", _priors, _sql)


@query(f"WITH {DOCS} {BEST}")
def q_label_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, test, kb = doc_model(spark, sf_dir)
    return clskb.labels(clskb.scores(test, kb, DOC, text="text"), DOC)


@query(f"WITH {DOCS} SELECT doc_id, held_out, class, round(exp(score - t) / sum(exp(score - t)) OVER (PARTITION BY doc_id), 6) AS confidence FROM (SELECT *, max(score) OVER (PARTITION BY doc_id) AS t FROM sc)")
def q_confidence_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, test, kb = doc_model(spark, sf_dir)
    made = clskb.confidences(clskb.scores(test, kb, DOC, text="text"), DOC)
    return made.select(*DOC, "class", F.round("confidence", 6).alias("confidence"))


@query(f"WITH {doc_sql('documents', 'lang')} {BEST.replace(', held_out', '')}")
def q_label_lang_k4(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = readers.table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    kb = clskb.counts(docs, "text", "lang")
    return clskb.labels(clskb.scores(docs, kb, ["doc_id"], text="text"), ["doc_id"])


WORDS_SQL = "list_transform(regexp_extract_all(coalesce(text, ''), '[A-Za-z]+'), lambda x: {'feature': lower(x)})"


@query(f"WITH {doc_sql(feats=WORDS_SQL)} {BEST}")
def q_words_only(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test, _ = doc_model(spark, sf_dir)
    kb = clskb.counts(train, "text", types=("word",))
    return clskb.labels(clskb.scores(test, kb, DOC, text="text", types=("word",)), DOC)


@query(f"""WITH {DOCS}, pres AS MATERIALIZED (SELECT DISTINCT doc_id, held_out, unnest(list_transform({FEATS}, lambda x: x.feature)) AS feature FROM every),
n AS (SELECT quality AS class, count(*) AS docs, count(*) / sum(count(*)) OVER () AS p FROM lab GROUP BY quality),
df AS (SELECT feature, quality AS class, count(*) AS df FROM pres JOIN lab USING (doc_id) GROUP BY ALL),
pr AS MATERIALIZED (SELECT f.feature, n.class, (1 + coalesce(df, 0)) / (2 + docs) AS q FROM (SELECT DISTINCT feature FROM df) f CROSS JOIN n LEFT JOIN df ON df.feature = f.feature AND df.class = n.class),
st AS (SELECT pr.class, sum(ln(1 - q)) + any_value(ln(p)) AS start FROM pr JOIN n ON n.class = pr.class GROUP BY pr.class),
bs AS (SELECT doc_id, pr.class, sum(ln(q / (1 - q))) AS s FROM pres JOIN pr ON pr.feature = pres.feature GROUP BY ALL)
SELECT doc_id, held_out, class, round(start + coalesce(s, 0), 4) AS score FROM every CROSS JOIN st LEFT JOIN bs USING (doc_id, class)""")
def q_bernoulli_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, test, _ = doc_model(spark, sf_dir)
    return clskb.bernoulli(test, train, DOC, "text").withColumn("score", F.round("score", 4))


# --- sessions on the relational site family --------------------------------------------------------------------------------

TRAINING = 9


def star_parts(spark: SparkSession, sf_dir: str, cfg: SessionConfig = SessionConfig(), strategy: str = "sequential", n: int = TRAINING):
    world = session.star_world(spark, sf_dir, cfg)
    chosen = (session.sequential if strategy == "sequential" else session.random)(world.hits, n)
    return world, stored(lambda: chosen, learnt(sf_dir, strategy, n), spark)


def learnt(sf_dir: str, strategy: str = "sequential", n: int = TRAINING) -> str:
    return f"training-{strategy}-{n}-{sf_dir}"


@query(oracle.session("SELECT site, CAST(i AS BIGINT) AS i, CAST(j AS BIGINT) AS j, page_id, element_id, round(w, 6) AS w FROM weighted"))
def q_eq1_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    part = world.of(chosen)
    made = navkb.component_weights(capture.user_script(part.elements, part.truth))
    return made.select("site", F.col("i").cast("long").alias("i"), F.col("j").cast("long").alias("j"), "page_id", "element_id", F.round("w", 6).alias("w"))


@query(oracle.session("SELECT term, round(weight, 6) AS weight, n_obs FROM nav"))
def q_nav_kb_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    return session.learn(world, chosen, SessionConfig(), learnt(sf_dir)).nav.withColumn("weight", F.round("weight", 6))


def _cls(scope: str):
    def made(spark, sf_dir):
        world, chosen = star_parts(spark, sf_dir)
        return clskb.triples(session.learn(world, chosen, SessionConfig(negative_scope=scope), learnt(sf_dir)).cls)

    return made


_TRIPLES = "SELECT feature, CAST(coalesce(sum(n) FILTER (class = 1), 0) AS BIGINT) AS n_pos, CAST(coalesce(sum(n) FILTER (class = 0), 0) AS BIGINT) AS n_neg FROM cls GROUP BY feature"
register("q_cls_kb", _cls("all_other"), oracle.session(_TRIPLES))
register("q_cls_kb_disjoint", _cls("disjoint"), oracle.session(_TRIPLES, scope="disjoint"))

for _agg in ("max", "avg", "sum"):

    def _weights(spark, sf_dir, agg=_agg):
        world, chosen = star_parts(spark, sf_dir)
        nav = navkb.top_share(session.learn(world, chosen, SessionConfig(), learnt(sf_dir)).nav, 0.5)
        made = navkb.element_weights(world.elements, nav, agg)
        return made.select("site", "page_id", "element_id", "kind", F.round("w", 6).alias("w"))

    register(f"q_elem_weight_{_agg}", _weights, oracle.session("SELECT site, page_id, element_id, kind, round(w, 6) AS w FROM ew", agg=_agg))


@query(oracle.session("SELECT site, page_id, el, round(odds, 6) AS odds FROM ans"))
def q_page_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    known = session.learn(world, chosen, SessionConfig(), learnt(sf_dir))
    made = clskb.page_answers(session.scored(world.elements, known, SessionConfig()), 0.5)
    return made.select("site", "page_id", "el", F.round("odds", 6).alias("odds"))


@query(oracle.session("SELECT site, page_id, CAST(len(agenda) AS INT) AS n, array_to_string(list_transform(agenda, lambda o: CASE o.t WHEN 0 THEN 'T' ELSE 'L' || CAST(o.dst AS VARCHAR) END), ' ') AS ops FROM agenda"))
def q_agenda(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    made, _, _ = session.facts(world, session.learn(world, chosen, SessionConfig(), learnt(sf_dir)), SessionConfig())
    ops = F.transform("agenda", lambda o: F.when(o.t == 0, "T").otherwise(F.concat(F.lit("L"), o.dst.cast("string"))))
    return made.select("site", "page_id", F.size("agenda").alias("n"), F.array_join(ops, " ").alias("ops"))


RESULT = ["site", "outcome", "page_id", "element_id", "visited"]


def located(cfg: SessionConfig, strategy: str = "sequential", n: int = TRAINING):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        world, chosen = star_parts(spark, sf_dir, cfg, strategy, n)
        return session.run_split(world, chosen, cfg, learnt(sf_dir, strategy, n)).select(*RESULT)

    return run


_FOUND = "SELECT site, outcome, page_id, element_id, visited FROM results"
for _mode in walk.MODES:
    register(f"q_locate_{_mode}", located(SessionConfig(mode=_mode)), oracle.session(_FOUND, _mode))
for _cap in (1, 3):
    register(f"q_locate_cap{_cap}", located(SessionConfig(page_cap=_cap)), oracle.session(_FOUND, cap=_cap))
for _engine in ("recursive", "grouped"):
    register(f"q_locate_{_engine}", located(SessionConfig(engine=_engine)), oracle.session(_FOUND))


def q_locate_lazy(spark: SparkSession, sf_dir: str) -> DataFrame:
    cfg = SessionConfig()
    world, chosen = star_parts(spark, sf_dir, cfg, "sequential", TRAINING)
    rest = world.of(world.hits.join(chosen, "site", "left_anti"))
    return session.locate_lazily(rest, session.learn(world, chosen, cfg, learnt(sf_dir)), cfg).select(*RESULT)


for _mode in ("both", "bayes_only"):
    register(f"q_locate_{_mode}_drop", located(SessionConfig(mode=_mode, oov="drop")), oracle.session(_FOUND, _mode, oov="drop"))
register("q_locate_lazy", q_locate_lazy, oracle.session(_FOUND))
register("q_train_random", located(SessionConfig(), "random"), oracle.session(_FOUND, strategy="random"))
for _n in (3, 6, 10):
    register(f"q_train_sequential_{_n}", located(SessionConfig(), n=_n), oracle.session(_FOUND, n=_n))
register(
    "q_locate_exhaustive", located(SessionConfig(mode="exhaustive")),
    oracle.session(f"""SELECT h.site, CASE WHEN b.el IS NULL THEN 'Not Found' ELSE 'Found' END AS outcome, b.page_id, b.el AS element_id, CAST(v.n AS INT) AS visited
FROM hits h LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY site ORDER BY round(odds, 9) DESC, page_id) AS r FROM ans) b ON b.site = h.site AND b.r = 1
LEFT JOIN (SELECT site, count(DISTINCT page_id) AS n FROM el GROUP BY site) v ON v.site = h.site WHERE h.pick > {TRAINING}"""),
)


def judged(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    return session.run_split(world, chosen, SessionConfig(), learnt(sf_dir))


@query(oracle.session("SELECT site, verdict, level FROM judged"))
def q_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(spark, sf_dir).select("site", "verdict", "level")


_EFFECT = """SELECT 'both' AS mode, rf, wf, rn, wn, round((rf + rn) / n, 6) AS correctness, round(rf / nullif(rf + wf, 0), 6) AS precision, round(rf / nullif(rel, 0), 6) AS recall
FROM (SELECT count(*) FILTER (verdict = 'RF') AS rf, count(*) FILTER (verdict = 'WF') AS wf, count(*) FILTER (verdict = 'RN') AS rn, count(*) FILTER (verdict = 'WN') AS wn, count(*) AS n, count(level) AS rel FROM judged)"""


@query(oracle.session(_EFFECT))
def q_effectiveness(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.effectiveness(judged(spark, sf_dir).withColumn("mode", F.lit("both")), "mode")


@query(oracle.session("SELECT round(avg(visited / level) FILTER (verdict = 'RF'), 6) AS rel_path_found, round(avg(visited) FILTER (verdict = 'RN'), 6) AS abs_path_not_found, CAST(sum(visited) AS BIGINT) AS pages FROM judged"))
def q_efficiency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.efficiency(judged(spark, sf_dir))


@query(oracle.session("SELECT coalesce(level, 0) AS level, count(*) AS n, round(avg(CASE WHEN verdict IN ('RF', 'RN') THEN 1.0 ELSE 0.0 END), 6) AS correctness FROM judged GROUP BY 1"))
def q_by_level(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.by_level(judged(spark, sf_dir))


@query(oracle.session("SELECT CAST(count(*) FILTER (verdict IN ('WF', 'WN')) AS BIGINT) AS wrong FROM judged"))
def q_wrong_decisions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.wrong(judged(spark, sf_dir))


@query(oracle.session(f"""SELECT 1 AS query_id, count(*) AS returned, count(*) AS selected, count(*) FILTER (h.pick <= {TRAINING}) AS training, count(*) FILTER (h.pick > {TRAINING}) AS testing,
  count(*) FILTER (h.pick > {TRAINING} AND g.site IS NULL) AS irrelevant, count(*) FILTER (h.pick > {TRAINING} AND g.site IS NOT NULL) AS relevant
FROM hits h LEFT JOIN (SELECT DISTINCT site FROM tr) g ON g.site = h.site"""))
def q_url_usage(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    return metrics.url_usage(world.hits.withColumn("query_id", F.lit(1)), world.hits, chosen, world.truth)


@query(oracle.session("""SELECT verdict, reason, count(*) AS n FROM (
  SELECT j.verdict, CASE WHEN verdict = 'WF' THEN 'look-alike' WHEN visited >= 10 THEN 'page cap' WHEN led = 0 THEN 'no described link' WHEN coalesce(best <= 0, true) THEN 'low confidence' ELSE 'other' END AS reason
  FROM judged j LEFT JOIN (
    SELECT t.site, max(o.odds) AS best, max(CASE WHEN l.page_id IS NOT NULL OR t.level = 1 THEN 1 ELSE 0 END) AS led FROM tr t
    LEFT JOIN (SELECT DISTINCT site, dst_page AS page_id FROM ew WHERE kind = 'link' AND w > 0) l ON l.site = t.site AND l.page_id = t.page_id
    LEFT JOIN odds o ON o.site = t.site AND o.page_id = t.page_id AND o.element_id = t.element_id GROUP BY t.site) b ON b.site = j.site
  WHERE verdict IN ('WF', 'WN')) GROUP BY ALL"""))
def q_failure_reasons(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    cfg = SessionConfig()
    known = session.learn(world, chosen, cfg, learnt(sf_dir))
    _, _, weights = session.facts(world, known, cfg)
    return metrics.failure_reasons(session.run_split(world, chosen, cfg, learnt(sf_dir)), world.truth, weights, session.scored(world.elements, known, cfg), cfg.page_cap)


_RATES = _EFFECT.removeprefix("SELECT 'both' AS mode, ")


@query(" UNION ALL ".join(f"SELECT '{oov}' AS oov, '{mode}' AS mode, * FROM ({oracle.session('SELECT ' + _RATES, mode, oov=oov)})" for oov in ("smooth", "drop") for mode in ("both", "bayes_only", "nav_only")))
def q_modes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Both kinds of knowledge against either alone, with unseen features smoothed (as published) and dropped."""
    world = session.star_world(spark, sf_dir, whole=False)
    chosen = session.sequential(world.hits, TRAINING)
    variants = [
        session.Variant({"oov": oov, "mode": mode}, chosen, world.truth, SessionConfig(oov=oov, mode=mode))
        for oov in ("smooth", "drop") for mode in ("both", "bayes_only", "nav_only")
    ]
    return metrics.effectiveness(stored(session.compared(world, variants).select("oov", "mode", "level", "verdict")), "oov", "mode")


@query()
def q_interleaved(spark: SparkSession, sf_dir: str) -> DataFrame:
    cfg = SessionConfig(oov="drop")
    made, _ = session.interleaved(session.star_world(spark, sf_dir, cfg), cfg)
    return metrics.effectiveness(made.withColumn("strategy", F.lit("interleaved")), "strategy")


SIZES = tuple(range(3, 11))


def strategy_sweep(spark: SparkSession, sf_dir: str, sizes: tuple[int, ...] = SIZES, cfg: SessionConfig = SessionConfig(oov="drop"), names: tuple[str, ...] = ("sequential", "random")) -> DataFrame:
    """Effectiveness and path lengths of each strategy (also interleaved) for each number of browsed sites."""
    kept = lambda made: stored(made.select("strategy", "size", "level", "verdict", "visited"))
    parts = []
    fixed = [name for name in names if name != "interleaved"]
    if fixed:
        world = session.star_world(spark, sf_dir, cfg, whole=cfg.max_sites is not None)
        pick = {"sequential": session.sequential, "random": session.random}
        # the sites of a size are among those of the greatest one
        most = {"sequential": stored(world.hits.filter(F.col("rank") <= max(sizes))), "random": stored(session.random(world.hits, max(sizes)))}
        variants = [session.Variant({"strategy": name, "size": n}, pick[name](most[name], n), world.truth, cfg) for n in sizes for name in fixed]
        parts.append(kept(session.compared(world, variants)))
    for n in sizes if "interleaved" in names else ():
        made = session.interleaved(session.star_world(spark, sf_dir, cfg), cfg, stop=session.StopRule(browses=n))[0]
        parts.append(kept(made.withColumns({"strategy": F.lit("interleaved"), "size": F.lit(n)})))
    out = functools.reduce(DataFrame.unionByName, parts)
    by = ["strategy", "size"]
    return metrics.effectiveness(out, *by).join(metrics.efficiency(out, *by), by)


_PATHS = "round(avg(visited / level) FILTER (verdict = 'RF'), 6) AS rel_path_found, round(avg(visited) FILTER (verdict = 'RN'), 6) AS abs_path_not_found, CAST(sum(visited) AS BIGINT) AS pages FROM judged"


@query(" UNION ALL ".join(
    f"SELECT '{how}' AS strategy, CAST({n} AS INT) AS size, * FROM ({oracle.session(f'SELECT * FROM (SELECT {_RATES}) CROSS JOIN (SELECT {_PATHS})', n=n, strategy=how, oov='drop')})"
    for n in SIZES for how in ("sequential", "random")
))
def q_strategies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return strategy_sweep(spark, sf_dir)


_RANGE = f"SELECT * FROM (SELECT {_RATES}) CROSS JOIN (SELECT {_PATHS})"


@query(" UNION ALL ".join(f"SELECT '{t}' AS target, * FROM ({oracle.session(_RANGE, n=10, oov='drop', target=t)})" for t in ("qr1", "qr2", "qr3")))
def q_range_of_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Price tables (QR1), shipping lists of returned lines (QR2) and promotional parts (QR3), sequential training with ten sites."""
    cfg, variants = SessionConfig(oov="drop"), []
    for target in ("qr1", "qr2", "qr3"):
        world = session.star_world(spark, sf_dir, cfg, target=target, whole=False)
        variants.append(session.Variant({"target": target}, session.sequential(world.hits, 10), world.truth, cfg))
    out = stored(session.compared(world, variants).select("target", "level", "verdict", "visited"))
    return metrics.effectiveness(out, "target").join(metrics.efficiency(out, "target"), "target")


#: Keyword queries by requirement: a specific and a coarse one where the requirement has two.
KEYWORDS = {"kq11": ("urgent order price", "qr1"), "kq12": ("order", "qr1"), "kq21": ("urgent shipping order", "qr2"), "kq22": ("shipping", "qr2"), "kq3": ("order shipping details", "qr3")}


@query(" UNION ALL ".join(f"SELECT '{name}' AS keywords, * FROM ({oracle.session(_RANGE, n=10, oov='drop', hits=oracle.searched(words), target=target)})" for name, (words, target) in KEYWORDS.items()))
def q_keyword_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Five keyword queries over three requirements: ranked hits, the hundred best as entrances, sequential training with ten."""
    out, cfg = None, SessionConfig(oov="drop")
    for name, (words, target) in KEYWORDS.items():
        world = session.searched_world(spark, sf_dir, words, target=target, cfg=cfg)
        made = session.run_split(world, session.sequential(world.hits, 10), cfg)
        part = stored(made.select(F.lit(name).alias("keywords"), "level", "verdict", "visited"))
        out = part if out is None else out.unionByName(part)
    return metrics.effectiveness(out, "keywords").join(metrics.efficiency(out, "keywords"), "keywords")


def keyword_interleaved(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = tuple(KEYWORDS), browses: int = 10) -> DataFrame:
    """The keyword queries with interleaved training."""
    out, cfg = None, SessionConfig(oov="drop")
    for name in names:
        words, target = KEYWORDS[name]
        made, _ = session.interleaved(session.searched_world(spark, sf_dir, words, target=target, cfg=cfg), cfg, stop=session.StopRule(browses))
        part = stored(made.select(F.lit(name).alias("keywords"), "level", "verdict", "visited"))
        out = part if out is None else out.unionByName(part)
    return metrics.effectiveness(out, "keywords").join(metrics.efficiency(out, "keywords"), "keywords")


@query()
def q_keyword_interleaved(spark: SparkSession, sf_dir: str) -> DataFrame:
    return keyword_interleaved(spark, sf_dir, ("kq11",))


@query(oracle.session("""SELECT r.site, t.description AS title, r.page_id, e.content AS segment FROM results r
JOIN el e ON e.site = r.site AND e.page_id = r.page_id AND e.element_id = r.element_id JOIN el t ON t.site = r.site AND t.page_id = r.page_id AND t.element_id = 0 WHERE outcome = 'Found'"""))
def q_present(spark: SparkSession, sf_dir: str) -> DataFrame:
    world, chosen = star_parts(spark, sf_dir)
    cfg = SessionConfig()
    return session.present(session.run_split(world, chosen, cfg, learnt(sf_dir)), world.elements)


# --- site graphs -----------------------------------------------------------------------------------------------------------

HOST = f"WITH RECURSIVE {readers.HOST_SQL}"


def host_graph(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    pages = readers.host_pages(spark, sf_dir)
    return pages, readers.host_edges(pages), pages.filter("r = 0").select("site", "page_id")


@query(f"{HOST} SELECT site, page_id, level FROM levels")
def q_levels_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, edges, roots = host_graph(spark, sf_dir)
    return sitegraph.levels(edges, roots)


@query(f"""{HOST} SELECT edge_class, count(*) AS n FROM (
  SELECT CASE WHEN e.dst_page IS NULL THEN 'dangling' WHEN e.dst_page = e.src_page THEN 'self' WHEN d.level < s.level THEN 'backward' ELSE 'in_site' END AS edge_class
  FROM edges e JOIN levels s ON s.site = e.site AND s.page_id = e.src_page LEFT JOIN levels d ON d.site = e.site AND d.page_id = e.dst_page) GROUP BY 1""")
def q_edge_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, edges, roots = host_graph(spark, sf_dir)
    return sitegraph.edge_classes(edges, sitegraph.levels(edges, roots)).groupBy("edge_class").agg(F.count(F.lit(1)).alias("n"))


@query(f"""{HOST} SELECT e.site, src_page, link_id, e.dst_page FROM edges e JOIN levels s ON s.site = e.site AND s.page_id = e.src_page
  JOIN levels d ON d.site = e.site AND d.page_id = e.dst_page WHERE e.dst_page <> e.src_page AND d.level >= s.level""")
def q_pruned_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, edges, roots = host_graph(spark, sf_dir)
    return sitegraph.prune(edges, sitegraph.levels(edges, roots))


_SITE_KEYS = {
    "host": "lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1))", "registrable": "regexp_extract(lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)), '([^.]+[.][^.]+)$', 1)",
    "directory": "lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) || regexp_extract(url, '^[a-z]+://[^/?#]+(/[^?#]*/)?', 1)",
}


@query(" UNION ALL ".join(f"SELECT '{k}' AS key, {x} AS site, count(*) AS pages FROM pages WHERE url IS NOT NULL GROUP BY 2" for k, x in _SITE_KEYS.items()))
def q_site_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages, out = readers.table(spark, sf_dir, "pages").filter("url is not null"), None
    for key in _SITE_KEYS:
        part = pages.groupBy(sitegraph.site_of(F.col("url"), key).alias("site")).agg(F.count(F.lit(1)).alias("pages")).select(F.lit(key).alias("key"), "site", "pages")
        out = part if out is None else out.unionByName(part)
    return out


@query(f"{HOST} SELECT site, count(*) AS pages, max(level) AS depth FROM levels GROUP BY site")
def q_site_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, edges, roots = host_graph(spark, sf_dir)
    return sitegraph.levels(edges, roots).groupBy("site").agg(F.count(F.lit(1)).alias("pages"), F.max("level").alias("depth"))


@query(f"""{HOST}, p(site, page_id, depth, trail) AS (SELECT site, page_id, 1, [page_id] FROM roots UNION ALL
  SELECT p.site, e.dst_page, depth + 1, list_append(trail, e.dst_page) FROM p JOIN (SELECT DISTINCT site, src_page, dst_page FROM edges WHERE dst_page IS NOT NULL) e ON e.site = p.site AND e.src_page = p.page_id
  WHERE depth < 4 AND NOT list_contains(trail, e.dst_page)) SELECT site, page_id, depth, count(*) AS n FROM p GROUP BY ALL""")
def q_path_depths(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, edges, roots = host_graph(spark, sf_dir)
    return sitegraph.paths(edges, roots, 4).groupBy("site", "page_id", "depth").agg(F.count(F.lit(1)).alias("n"))


# --- segments ----------------------------------------------------------------------------------------------------------------


@query("SELECT doc_id, CAST(line - 1 AS INTEGER) AS line, md5(content) AS h FROM (SELECT doc_id, unnest(l) AS content, generate_subscripts(l, 1) AS line FROM (SELECT doc_id, string_split(text, chr(10)) AS l FROM documents WHERE text IS NOT NULL)) WHERE content <> ''")
def q_segments_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.lines(readers.table(spark, sf_dir, "documents")).select("doc_id", "line", F.md5("content").alias("h"))


@query(segment.FLAT_SQL)
def q_segments_flat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.parse_flat(readers.table(spark, sf_dir, "pages"))


@query()
def q_segments_html(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.parse_pages(readers.host_pages(spark, sf_dir))


_XML_FIELDS = {"name": "c_name", "nation": "c_nationkey", "segment": "c_mktsegment"}


@query(" UNION ALL ".join(f"SELECT c_custkey AS page_id, CAST({k} AS INTEGER) AS element_id, '{n}' AS description, CAST({c} AS VARCHAR) AS content FROM customer WHERE {c} IS NOT NULL" for k, (n, c) in enumerate(_XML_FIELDS.items(), 1)))
def q_xml_elements(spark: SparkSession, sf_dir: str) -> DataFrame:
    def element(name: str, column: str):
        value = F.replace(F.replace(F.col(column).cast("string"), F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;"))
        return F.coalesce(F.concat(F.lit(f"<{name}>"), value, F.lit(f"</{name}>")), F.lit(""))

    xml = F.concat(F.lit("<customer>"), *(element(*x) for x in _XML_FIELDS.items()), F.lit("</customer>"))
    return segment.parse_xml(readers.table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("page_id"), xml.alias("xml")), list(_XML_FIELDS))


_OWN = f"WITH {star.duck()}, e AS MATERIALIZED (SELECT *, CASE WHEN element_id = 0 THEN '' ELSE description END AS own FROM star_elements)"


@query(f"{_OWN} SELECT a.site, a.page_id, a.element_id, trim(coalesce(string_agg(nullif(c.own, ''), ' ' ORDER BY c.lft, c.own), '')) AS content FROM e a JOIN e c ON c.site = a.site AND c.page_id = a.page_id AND c.lft BETWEEN a.lft AND a.rgt GROUP BY ALL")
def q_content_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.rollup_content(star.star(spark, sf_dir).elements.withColumn("own", F.when(F.col("element_id") == 0, "").otherwise(F.col("description"))))


@query(f"{_OWN} SELECT site, page_id, element_id, parent FROM (SELECT l.site, l.page_id, l.element_id, s.element_id AS parent, row_number() OVER (PARTITION BY l.site, l.page_id, l.element_id ORDER BY s.rgt - s.lft) AS r FROM e l JOIN e s ON s.site = l.site AND s.page_id = l.page_id AND s.kind = 'segment' AND s.lft < l.lft AND s.rgt > l.rgt WHERE l.kind = 'link') WHERE r = 1")
def q_links_parent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.attach_links(star.star(spark, sf_dir).elements)


@query(f"{_OWN} SELECT site, page_id, element_id, last_value(CASE WHEN seg_type = 'heading' THEN description END IGNORE NULLS) OVER (PARTITION BY site, page_id ORDER BY lft ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS heading FROM e WHERE kind = 'segment'")
def q_descriptions(spark: SparkSession, sf_dir: str) -> DataFrame:
    return segment.preceding_heading(star.star(spark, sf_dir).elements).select("site", "page_id", "element_id", "heading")


# --- the search engine's stand-in ------------------------------------------------------------------------------------------

_QUERIES = {1: "reading that thing", 2: "le la que"}
_TERM = lexer.nav_terms_sql("coalesce(text, '')", stem=False)
SEARCH = f"""
dt AS MATERIALIZED (SELECT doc_id AS doc, {_TERM} AS t FROM documents),
p AS MATERIALIZED (SELECT term, doc, length, count(*) AS tf FROM (SELECT doc, len(t) AS length, unnest(t) AS term FROM dt) GROUP BY ALL),
stat AS (SELECT count(*) AS n, avg(len(t)) AS mean FROM dt),
q AS (SELECT DISTINCT query_id, unnest({lexer.nav_terms_sql('text', stem=False)}) AS term FROM (VALUES (1, 'reading that thing'), (2, 'le la que')) AS k(query_id, text)),
d AS (SELECT term, count(*) AS df FROM p GROUP BY term)"""


def searched(model: str):
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs = readers.table(spark, sf_dir, "documents")
        size = F.size(lexer.nav_terms(F.coalesce("text", F.lit("")), "none"))
        n, mean = docs.agg(F.count(F.lit(1)), F.avg(size)).first()
        return hits.search(hits.index(docs, stem="none"), hits.analysed(spark, _QUERIES, "none"), n, mean, model=model)

    return run


def _search_sql(score: str) -> str:
    return f"WITH {SEARCH}, s AS (SELECT query_id, doc, round(sum({score}), 6) AS score FROM p JOIN q USING (term) JOIN d USING (term) CROSS JOIN stat GROUP BY ALL) SELECT query_id, CAST(rank AS INT) AS rank, doc, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, doc) AS rank FROM s) WHERE rank <= 100"


register("q_hits_bm25", searched("bm25"), _search_sql("ln(1 + (n - df + 0.5) / (df + 0.5)) * tf * 2.2 / (tf + 1.2 * (0.25 + 0.75 * length / mean))"))
register("q_hits_tfidf", searched("tfidf"), _search_sql("(1 + ln(tf)) * ln(n / df)"))


@query("WITH h AS (SELECT 1 AS query_id, CAST(doc_id + 1 AS INT) AS rank, doc_id AS doc FROM documents) SELECT query_id, rank, doc FROM (SELECT h.*, row_number() OVER (PARTITION BY query_id, md5(text) ORDER BY rank) AS r FROM h JOIN documents d ON d.doc_id = h.doc WHERE lang = 'en' AND length(text) > 0) WHERE r = 1")
def q_hits_clean(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = readers.table(spark, sf_dir, "documents")
    found = docs.select(F.lit(1).alias("query_id"), (F.col("doc_id") + 1).cast("int").alias("rank"), F.col("doc_id").alias("doc"))
    return hits.clean(found, docs)


_CANON = "lower(regexp_extract(u, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?]*)', 1)) || substr(u, length(regexp_extract(u, '^([A-Za-z][A-Za-z0-9+.-]*://[^/?]*)', 1)) + 1)"
_HITS = f"""h AS (SELECT 1 AS query_id, row_number() OVER (ORDER BY md5(CAST(page_id AS VARCHAR))) AS rank, page_id FROM pages),
u AS (SELECT page_id, regexp_replace(regexp_replace(url, '#.*$', ''), '/+$', '') AS u FROM pages WHERE url IS NOT NULL AND regexp_matches(coalesce(html, ''), '<[A-Za-z!/]')),
c AS (SELECT query_id, rank, h.page_id, row_number() OVER (PARTITION BY {_CANON} ORDER BY rank) AS r FROM h JOIN u ON u.page_id = h.page_id),
good AS (SELECT query_id, rank, page_id FROM c WHERE r = 1)"""


def page_hits(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    """Every page as a hit, in an order by a hash; and the pages."""
    pages = readers.table(spark, sf_dir, "pages")
    order = pages.select(F.md5(F.col("page_id").cast("string")).alias("site"), "page_id")
    return session.ranked(order.select("site")).join(order, "site").select(F.lit(1).alias("query_id"), "rank", "page_id"), pages


@query(f"WITH {_HITS} SELECT query_id, rank, page_id FROM good")
def q_hits_clean_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hits.clean_pages(*page_hits(spark, sf_dir))


@query(f"""WITH {_HITS}, s AS (SELECT query_id, {_SITE_KEYS['host']} AS site, rank, g.page_id FROM good g JOIN pages p ON p.page_id = g.page_id),
b AS (SELECT query_id, site, min(rank) AS rank, arg_min(page_id, rank) AS page_id FROM s WHERE site <> '' GROUP BY ALL)
SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY rank) AS INT) AS rank, site, page_id FROM b""")
def q_entrances(spark: SparkSession, sf_dir: str) -> DataFrame:
    found, pages = page_hits(spark, sf_dir)
    return hits.entrances(hits.clean_pages(found, pages), pages)


# --- actions -----------------------------------------------------------------------------------------------------------------

ACTIONS = """a AS (SELECT event_id, user_id, ts, CASE event_type WHEN 'signup' THEN 'enter' WHEN 'view' THEN 'page' WHEN 'click' THEN 'follow' WHEN 'purchase' THEN 'mark' WHEN 'error' THEN 'reject' END AS action,
  CAST(json_extract_string(props, '$.k') AS BIGINT) AS element FROM events)"""


@query(f"WITH {ACTIONS} SELECT action, count(*) AS n, count(DISTINCT user_id) AS users, sum(element) AS elements FROM a GROUP BY action")
def q_actions(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = readers.actions(readers.table(spark, sf_dir, "events"))
    return made.groupBy("action").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("user_id").alias("users"), F.sum("element").alias("elements"))


@query(f"""WITH {ACTIONS}, s AS (SELECT *, CASE WHEN ts - lag(ts) OVER w < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS starts FROM a WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT *, sum(starts) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM s)
SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start_s, count(*) AS n, CAST(count(*) FILTER (action = 'mark') AS BIGINT) AS marks, CAST(count(*) FILTER (action = 'reject') AS BIGINT) AS rejects FROM g GROUP BY user_id, k""")
def q_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    made = capture.sessions(readers.actions(readers.table(spark, sf_dir, "events")))
    return made.select("user_id", F.unix_timestamp("start").alias("start_s"), "n", "marks", "rejects")


@query(f"""WITH {ACTIONS}, f AS (SELECT *, coalesce(sum(CASE WHEN action IN ('mark', 'reject') THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS path FROM a),
k AS (SELECT *, max(CASE WHEN action = 'mark' THEN event_id END) OVER (PARTITION BY user_id, path) AS mark_id FROM f WHERE action IN ('follow', 'mark', 'reject'))
SELECT user_id, mark_id, CAST(row_number() OVER (PARTITION BY user_id, path ORDER BY ts, event_id) AS INT) AS i, element FROM k WHERE mark_id IS NOT NULL""")
def q_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return capture.nav_paths(readers.actions(readers.table(spark, sf_dir, "events")))


@query(f"""WITH {ACTIONS}, f AS (SELECT *, coalesce(sum(CASE WHEN action IN ('mark', 'reject') THEN 1 ELSE 0 END) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS path FROM a),
k AS (SELECT *, max(CASE WHEN action = 'mark' THEN event_id END) OVER (PARTITION BY user_id, path) AS mark_id FROM f WHERE action IN ('follow', 'mark', 'reject')),
p AS (SELECT mark_id, element, row_number() OVER (PARTITION BY user_id, path ORDER BY ts, event_id) AS i, count(*) OVER (PARTITION BY user_id, path) AS d FROM k WHERE mark_id IS NOT NULL),
t AS (SELECT i * 1.0 / d AS w, {lexer.nav_terms_sql('p_name')} AS t FROM p JOIN part ON p_partkey = element),
s AS (SELECT unnest(t) AS term, w / len(t) AS w FROM t) SELECT term, round(sum(w), 6) AS weight, count(*) AS n_obs FROM s GROUP BY term""")
def q_path_knowledge(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Navigation knowledge from marked paths of the action table; the stream's learner gives the same."""
    paths = capture.nav_paths(readers.actions(readers.table(spark, sf_dir, "events")))
    names = readers.table(spark, sf_dir, "part").select(F.col("p_partkey").alias("element"), F.col("p_name").alias("description"))
    return navkb.accumulate(navkb.path_terms(paths, names)).withColumn("weight", F.round("weight", 6))


for _name, _size, _slide, _sql in (
    ("tumbling", "1 day", None, "time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01')"),
    ("sliding", "1 day", "6 hours", "unnest([time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL (x) HOUR FOR x IN [0, 6, 12, 18]])"),
):

    def _window(spark, sf_dir, size=_size, slide=_slide):
        made = readers.actions(readers.table(spark, sf_dir, "events"))
        made = made.groupBy(F.window("ts", size, slide or size).alias("w"), "action").agg(F.count(F.lit(1)).alias("n"))
        return made.select(F.unix_timestamp("w.start").alias("start_s"), "action", "n")

    register(f"q_window_{_name}", _window, f"WITH {ACTIONS} SELECT epoch(b)::BIGINT AS start_s, action, count(*) AS n FROM (SELECT {_sql} AS b, action FROM a) GROUP BY ALL")

for _name, (_f, _sql) in relational.QUERIES.items():
    register(_name, _f, _sql)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return QUERIES["q_locate_both"](spark, sf_dir)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracles() -> dict[str, str]:
    return dict(ORACLES)
