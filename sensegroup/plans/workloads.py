"""The experiments on the given tables: shared inputs are made once, every workload returns one tidy table."""

from __future__ import annotations

import threading
import time
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..config import RunConfig, legal_configs
from ..functions.text import tokens
from ..operators import affinity, baselines, completion, corpus, hac, html_context, knowledge, linking, metrics, similarity, tri_stage, url_filter
from ..sources.tables import load, settle
from . import planner

#: A log grid of thresholds, and the quantiles that affinity propagation's preference is tuned over.
GRID = [0.002, 0.003, 0.004, 0.006, 0.008, 0.012, 0.016, 0.024, 0.032, 0.048, 0.064, 0.09, 0.13, 0.18, 0.25, 0.35, 0.45, 0.6, 0.75, 0.9]
QUANTILES = [0.0, 0.1, 0.25, 0.5, 0.75, 0.9]


def side_by_side(*makes: Callable) -> list:
    """What each of them makes, all at the same time: most steps wait for few tasks and leave cores idle."""
    with ThreadPoolExecutor(max(1, len(makes))) as pool:
        return [made.result() for made in [pool.submit(make) for make in makes]]


class once(cached_property):
    """A cached property that is made once, whichever threads ask for it at the same time."""

    def __get__(self, obj, owner=None):
        if obj is None:
            return self
        with obj.lock(self.attrname):
            return super().__get__(obj, owner)


class Study:
    """Result lists, contexts, knowledge base and vectors of a set of queries, each made once and written to the shared folder."""

    def __init__(self, spark: SparkSession, sf_dir: str, queries: DataFrame | Callable[[], DataFrame] | None = None, cfg: RunConfig | None = None, complete: bool = True):
        self.spark, self.sf_dir, self.cfg, self.complete = spark, sf_dir, cfg or RunConfig(), complete
        self._queries = queries if queries is not None else corpus.labelled_queries(spark)
        self._locks: dict = {}
        self._contexts: dict[tuple, DataFrame] = {}
        self._mentions: dict[tuple, DataFrame] = {}
        self._vectors: dict[tuple, DataFrame] = {}

    def lock(self, name) -> threading.RLock:
        """The lock of one thing that is made once; what it is made of has locks of its own and never waits for it."""
        return self._locks.setdefault(name, threading.RLock())

    def _once(self, kept: dict, name: str, key: tuple, make: Callable[[], DataFrame]) -> DataFrame:
        with self.lock((name, key)):
            if key not in kept:
                kept[key] = make()
            return kept[key]

    @once
    def queries(self) -> DataFrame:
        """Those given, or what the given function makes; so its work can go beside that of the base."""
        return self._queries() if callable(self._queries) else self._queries

    @once
    def results(self) -> DataFrame:
        return settle(corpus.results(self.spark, self.sf_dir, self.queries, self.cfg.top_k), "results")

    @once
    def items(self) -> DataFrame:
        return self.results.select("query_id", F.col("page_id").alias("item_id")).distinct()

    @once
    def kb(self) -> DataFrame:
        return settle(knowledge.titled_articles(self.articles, self.words), "kb")

    @once
    def articles(self) -> DataFrame:
        return settle(knowledge.collapsed(load(self.spark, self.sf_dir, "documents", ["doc_id", "text", "lang"])), "articles")

    @once
    def words(self) -> DataFrame:
        return settle(knowledge.word_counts(self.articles), "words")

    @once
    def n_articles(self) -> int:
        return self.articles.count()

    @once
    def links(self) -> DataFrame:
        seeds = knowledge.seed_links(self.articles, self.kb)
        return settle(completion.complete_links(self.articles, self.kb, seeds, words=self.words) if self.complete else seeds, "links")

    @once
    def idf(self) -> DataFrame:
        return settle(linking.idf_of(self.links, self.n_articles), "idf")

    @once
    def bigrams(self) -> DataFrame:
        return settle(url_filter.bigram_model(word_sample(self.articles, words=self.words), url_filter.noise_tokens(self.spark, 2000)), "bigrams")

    def ahead(self, context: str = "sibling", text: bool = True, tags: bool = False, use_filter: bool = True) -> None:
        """Makes the links and, in the time in which they leave cores idle, what does not need them: the result lists beside
        the base, then contexts and the mentions in their texts (``text``) and addresses (``tags``)."""
        if "links" in self.__dict__:
            return
        side_by_side(lambda: (self.kb, self.n_articles), lambda: self.results)
        beside = [lambda: self.mentions(context)] * text + [lambda: self.tag_mentions(use_filter)] * tags
        side_by_side(lambda: self.links, lambda: [make() for make in beside])

    @once
    def neighbours(self) -> DataFrame:
        return settle(knowledge.concept_neighbours(self.links, self.kb), "neighbours")

    @once
    def titles(self):
        return html_context.titles_of(self.kb)

    def contexts(self, mode: str, **changes) -> DataFrame:
        """query_id, item_id, src, alt, fragments, text of one context option."""
        def make() -> DataFrame:
            options = {"window": self.cfg.window_tokens, "max_hits": self.cfg.max_query_hits, "list_rule": self.cfg.list_rule} | changes
            titles = self.titles if self.cfg.require_concept else None
            pages = corpus.illustrated_pages(self.spark, self.sf_dir)
            found = html_context.contexts(self.results, pages, mode, titles, **options)
            return settle(found.withColumnsRenamed({"page_id": "item_id", "plain_text": "text"}), f"contexts-{mode}")

        return self._once(self._contexts, "contexts", (mode, *sorted(changes.items())), make)

    def mentions(self, mode: str, **changes) -> DataFrame:
        """The mentions in the texts of one context option, written once, as linking asks for them several times."""
        items = lambda: self.contexts(mode, **changes).select("query_id", "item_id", "text")
        return self._once(self._mentions, "mentions", (mode, *sorted(changes.items())), lambda: settle(linking.detect_mentions(items(), self.kb), "mentions"))

    def vectors(self, mode: str, representation: str, **changes) -> DataFrame:
        def make() -> DataFrame:
            if representation == "concepts":
                if not changes:
                    self.ahead(mode)
                return settle(self._in_context(self.mentions(mode, **changes), f"cf-{mode}"), f"vectors-{mode}-{representation}")
            items = self.contexts(mode, **changes).select("query_id", "item_id", "text")
            if representation == "bow":
                made = baselines.bow_vectors(items).drop("word")
            elif representation == "bow_terms":
                made = baselines.bow_vectors(items, kb=self.kb).drop("word")
            else:
                bag = linking.bag_of_concepts(linking.detect_mentions(items, self.kb), self.kb)
                made = linking.cf_idf(linking.concept_frequency(bag), self.surface_idf)
            return settle(made, f"vectors-{mode}-{representation}")

        return self._once(self._vectors, "vectors", (mode, representation, *sorted(changes.items())), make)

    def _in_context(self, mentions: DataFrame, name: str) -> DataFrame:
        """Weighted concepts of the items with these mentions; the frequencies of documents are counted beside the choice of senses."""
        linked = linking.link_mentions(mentions, self.kb, self.links, "context")
        cf, idf = side_by_side(lambda: settle(linking.concept_frequency(linked), name), lambda: self.idf)
        return linking.cf_idf(cf, idf)

    @once
    def surface_idf(self) -> DataFrame:
        """idf of surfaces, named by their smallest concept: without senses, a surface's links count together."""
        axes = self.kb.groupBy("surface").agg(F.min("concept_id").alias("axis"))
        rows = self.links.join(axes, "surface").select("article_id", F.col("axis").alias("concept_id"))
        return settle(linking.idf_of(rows, self.n_articles), "surface-idf")

    def tag_mentions(self, use_filter: bool = True) -> DataFrame:
        """The mentions in the address' pieces (random ones dropped) and the label of every image."""

        def make() -> DataFrame:
            tagged = html_context.tag_context(self.contexts("sibling").select("query_id", "item_id", "src", "alt"))
            pieces = tagged.select("query_id", "item_id", F.explode("url_tokens").alias("token"))
            if use_filter:
                kept = url_filter.score_tokens(pieces, self.bigrams).filter("keep").select("token")
                pieces = pieces.join(kept, "token", "left_semi")
            labels = tagged.select("query_id", "item_id", F.explode("alt_tokens").alias("token"))
            words = pieces.unionByName(labels).groupBy("query_id", "item_id").agg(F.array_join(F.collect_list("token"), " ").alias("text"))
            return settle(linking.detect_mentions(words, self.kb), "tag-mentions")

        return self._once(self._mentions, "mentions", ("tag", use_filter), make)

    def tag_vectors(self, use_filter: bool = True) -> DataFrame:
        """Vectors of the first stage: concepts of the address' pieces (random ones dropped) and of the label."""

        def make() -> DataFrame:
            self.ahead(text=False, tags=True, use_filter=use_filter)
            return settle(self._in_context(self.tag_mentions(use_filter), "cf-tag"), "vectors-tag")

        return self._once(self._vectors, "vectors", ("tag", use_filter), make)

    def run(self, cfg: RunConfig) -> DataFrame:
        """query_id, item_id, cluster_id by one configuration."""
        if not cfg.legal:
            raise ValueError(f"the three-stage clusterer takes sibling contexts and concepts alone: {cfg}")
        if cfg.clusterer == "tri_stage":
            stages = self.stages(cfg)
            return stages.filter(F.col("stage") == 3).drop("stage")
        vectors = self.vectors(cfg.context, cfg.representation)
        if cfg.clusterer == "affinity":
            propagate = affinity.affinity if self.engine(cfg) == "grouped" else affinity.affinity_rounds
            return propagate(vectors, self.items, cfg.preference, cfg.damping, cfg.max_iter).select("query_id", "item_id", "cluster_id")
        return hac.hac(vectors, self.items, cfg.threshold, cfg.linkage, engine=self.engine(cfg))

    def engine(self, cfg: RunConfig) -> str:
        """One task a query, or rounds of joins; a query has at most ``top_k`` items, so only larger settings need a count."""
        most = self.cfg.top_k if self.cfg.top_k <= hac.MAX_GROUP else planner.largest_group(self.results)
        return planner.explain_plan(cfg, most).choice("clusterer")

    def stages(self, cfg: RunConfig, context: str = "sibling", begun: DataFrame | None = None) -> DataFrame:
        late = {2, 3} & {*cfg.stages}  # the first stage reads tag vectors alone, so nothing else is made for it
        self.ahead(context, bool(late), 1 in cfg.stages, cfg.url_filter)
        makes = {"tags": lambda: self.tag_vectors(cfg.url_filter)} if 1 in cfg.stages else {}
        makes |= {"vectors": lambda: self.vectors(context, "concepts")} if late else {}
        makes |= {"neighbours": lambda: self.neighbours} if 3 in late else {}
        made = dict(zip(makes, side_by_side(*makes.values()), strict=True))
        return tri_stage.tri_stage(self.items, made.get("tags"), made.get("vectors"), made.get("neighbours"), self.idf if 3 in late else None, cfg, self.engine(cfg), begun)

    def gold(self, kind: str = "lang") -> DataFrame:
        return corpus.gold(self.spark, self.sf_dir, kind).withColumnRenamed("page_id", "item_id")


def word_sample(articles: DataFrame, least: int = 4, words: DataFrame | None = None) -> DataFrame:
    """token: words of the corpus, letters only, as examples of meaningful pieces; ``words`` are the articles' words (surface), where they are known."""
    found = words.select(F.col("surface").alias("token")) if words is not None else articles.select(F.explode(F.array_distinct(tokens(F.col("text")))).alias("token"))
    return found.filter(F.length("token") >= least).distinct()


def methods(study: Study, cfg: RunConfig) -> dict[str, DataFrame]:
    """The methods that are compared: three stages, words, and the hybrid of words and visual vectors (which carry no signal here)."""
    words = study.vectors("sibling", "bow")
    visual = baselines.visual_features(study.results, baselines.embeddings_of(study.spark, study.sf_dir))
    return {
        "tri_stage": study.run(cfg),
        "bow": hac.hac(words, study.items, cfg.threshold),
        "hybrid_raw": baselines.hybrid(words, visual, study.items, threshold=cfg.threshold),
        "one_list": baselines.trivial(study.items, "one"),
        "singletons": baselines.trivial(study.items, "alone"),
    }


def together(parts: dict[str, DataFrame]) -> DataFrame:
    out = None
    for name, df in parts.items():
        rows = df.select(F.lit(name).alias("method"), "query_id", "item_id", "cluster_id")
        out = rows if out is None else out.unionByName(rows)
    return out


def w2_table(spark, sf_dir, cfg: RunConfig | None = None, gold: str = "lang") -> DataFrame:
    """F1 and NMI of each method on every labelled query, and their means."""
    study, cfg = Study(spark, sf_dir), cfg or RunConfig()
    return metrics.score_table(settle(together(methods(study, cfg)), "methods"), study.gold(gold))


def w2_protocol(spark, sf_dir, grid: list[float] | None = None, gold: str = "lang") -> DataFrame:
    """role, method, threshold, query_id, f1, nmi: every method's threshold is chosen on the queries outside the labelled
    ones, by mean F1 over one grid for all, and frozen; then the labelled queries are scored (role ``scored``; ``tuned`` rows show the choice)."""
    grid = grid or [0.002, 0.004, 0.008, 0.016, 0.032, 0.064, 0.13, 0.25, 0.45]
    queries, base, out = settle(corpus.sense_queries(spark, sf_dir), "queries"), RunConfig(), None
    outside = Study(spark, sf_dir, queries.filter("NOT labelled"))
    scored = Study(spark, sf_dir)
    scored.__dict__ |= {k: getattr(outside, k) for k in ("kb", "articles", "words", "n_articles", "links", "idf", "neighbours", "titles")}  # the same base serves both

    def visual(study: Study) -> DataFrame:
        return settle(baselines.visual_features(study.results, baselines.embeddings_of(spark, sf_dir)), "visual")

    def fused(study: Study) -> DataFrame:
        return settle(baselines.fused_pairs(study.vectors("sibling", "bow"), visual(study)), "fused")

    pairs = {id(study): fused(study) for study in (outside, scored)}
    run = {
        "tri_stage": lambda study, t: study.run(base.with_(text_sim=t, expand_sim=t)),
        "bow": lambda study, t: hac.hac(study.vectors("sibling", "bow"), study.items, t),
        "hybrid": lambda study, t: baselines.cluster_pairs(pairs[id(study)], study.items, t),
    }

    def each(of: Callable[[float], DataFrame]) -> DataFrame:
        tried = side_by_side(*[lambda t=t: of(t).select(F.lit(t).alias("threshold"), "query_id", "item_id", "cluster_id") for t in grid])
        return settle(reduce(DataFrame.unionByName, tried), "tried")

    def staged() -> DataFrame:
        """The first stage does not hang on the threshold, so it is made once for the whole grid."""
        first = outside.stages(base.with_(text_sim=grid[0], expand_sim=grid[0], stages=(1,))).filter("stage = 1")
        begun = settle(first.select("query_id", "item_id", "cluster_id"), "stage-1")
        return each(lambda t: outside.stages(base.with_(text_sim=t, expand_sim=t), begun=begun).filter("stage = 3"))

    def by_dendrogram() -> DataFrame:
        """The merges down to any threshold are the first ones of one dendrogram; queries beyond a task go by rounds, threshold by threshold."""
        if outside.engine(base.with_(clusterer="hac")) != "grouped" or min(grid) <= 0:
            return each(lambda t: run["bow"](outside, t))
        log = settle(hac.dendrogram(outside.vectors("sibling", "bow")), "dendrogram")
        return settle(hac.cut(log, outside.items, grid), "tried")

    tries = {"tri_stage": staged, "bow": by_dendrogram, "hybrid": lambda: each(lambda t: run["hybrid"](outside, t))}
    for method, make in run.items():
        every = tries[method]()
        means = metrics.scores(every, outside.gold(gold), ("query_id", "threshold")).groupBy("threshold").agg(F.avg("f1").alias("f1"), F.avg("nmi").alias("nmi"))
        means = settle(means, "means")
        best = means.orderBy(F.desc(F.round("f1", 9)), "threshold").first()
        frozen = best["threshold"] if best else grid[0]
        table = metrics.score_table(settle(together({method: make(scored, frozen)}), method), scored.gold(gold))
        rows = table.select(F.lit("scored").alias("role"), "method", F.lit(frozen).alias("threshold"), "query_id", "f1", "nmi")
        rows = rows.unionByName(means.select(F.lit("tuned").alias("role"), F.lit(method).alias("method"), "threshold", F.lit(None).cast("long").alias("query_id"), "f1", "nmi"))
        out = rows if out is None else out.unionByName(rows)
    return out


def w3_grid(spark, sf_dir, cfg: RunConfig | None = None, configs: list[RunConfig] | None = None) -> DataFrame:
    """method (context/representation/clusterer), query_id, f1, nmi of the 19 legal combinations."""
    study = Study(spark, sf_dir, cfg=cfg)
    parts = {f"{c.context}/{c.representation}/{c.clusterer}": study.run(c) for c in configs or legal_configs()}
    return metrics.score_table(settle(together(parts), "grid"), study.gold())


def tune(study: Study, vectors: DataFrame, linkage: str = "average", grid: list[float] | None = None) -> DataFrame:
    """threshold, f1, nmi, n_clusters: means over the study's queries, from one dendrogram a query."""
    log = settle(hac.dendrogram(vectors, linkage), "dendrogram")
    parts = settle(hac.cut(log, study.items, grid or GRID), "cuts")
    scores = metrics.scores(parts, study.gold(), ("query_id", "threshold"))
    sizes = parts.groupBy("query_id", "threshold").agg(F.countDistinct("cluster_id").alias("n"))
    joined = scores.join(sizes, ["query_id", "threshold"])
    return joined.groupBy("threshold").agg(F.avg("f1").alias("f1"), F.avg("nmi").alias("nmi"), F.avg("n").alias("n_clusters"))


def w5_sweep(spark, sf_dir, representation: str = "concepts", labelled: bool = False) -> DataFrame:
    """Thresholds tuned on the queries outside the labelled ones (or, for the upper bound, on those)."""
    study = Study(spark, sf_dir, lambda: settle(corpus.sense_queries(spark, sf_dir).filter(F.col("labelled") == labelled), "queries"))
    return tune(study, study.vectors("sibling", representation))


def w5_preferences(spark, sf_dir, quantiles: list[float] | None = None, labelled: bool = False) -> DataFrame:
    """preference (quantile of the similarities), f1, nmi of affinity propagation, on the queries outside the labelled ones (or on those)."""
    study = Study(spark, sf_dir, lambda: settle(corpus.sense_queries(spark, sf_dir).filter(F.col("labelled") == labelled), "queries"))
    vectors = study.vectors("sibling", "concepts")
    parts = {f"q{q}": affinity.affinity(vectors, study.items, f"q{q}") for q in quantiles or QUANTILES}
    table = metrics.score_table(settle(together(parts), "preferences"), study.gold())
    return table.filter("query_id IS NULL").select(F.col("method").alias("preference"), "f1", "nmi")


def w41_ablations(spark, sf_dir) -> DataFrame:
    """Scores without some stages, the URL filter, link completion, the list rule or the query's context."""
    base, study = RunConfig(), Study(spark, sf_dir)
    of = lambda stages, n: stages.filter(F.col("stage") == n).drop("stage")
    # a run's earlier stages are the runs that end there
    parts = {f"stages {tuple(range(first, n + 1))}": of(stages, n) for first, stages in ((1, study.stages(base)), (2, study.stages(base.with_(stages=(2, 3))))) for n in range(first, 4)}
    parts["no url filter"] = study.run(base.with_(url_filter=False))
    parts["no query context"] = of(study.stages(base, "sibling_image"), 3)
    shared = ("results", "articles", "words", "kb", "n_articles", "titles", "bigrams")  # by all variants; links by those that complete them
    seeds, flat = Study(spark, sf_dir, complete=False), Study(spark, sf_dir, cfg=base.with_(list_rule=False))
    for other, names in ((seeds, shared), (flat, (*shared, "links", "idf", "neighbours"))):
        other.__dict__ |= {k: study.__dict__[k] for k in names if k in study.__dict__}
    seeds._contexts, seeds._mentions = study._contexts, study._mentions
    parts["seed links only"], parts["no list rule"] = seeds.run(base), flat.run(base)
    return metrics.score_table(settle(together(parts), "ablations"), study.gold())


def w12_planted(spark, sf_dir, strengths: tuple[float, ...] = (0.0, 0.5, 1.0, 2.0)) -> DataFrame:
    """method (strength of the planted visual signal and mode), query_id, f1, nmi of the hybrids."""
    study, parts = Study(spark, sf_dir), {}
    words, gold = study.vectors("sibling", "bow"), study.gold()
    for s in strengths:
        visual = settle(baselines.visual_features(study.results, baselines.embeddings_of(spark, sf_dir), gold, s), "visual")
        parts[f"fused {s}"] = baselines.hybrid(words, visual, study.items)
        parts[f"two phases {s}"] = baselines.hybrid(words, visual, study.items, "two_phase")
        parts[f"visual {s}"] = baselines.visual_clusters(visual, 0.3)
    return metrics.score_table(settle(together(parts), "planted"), gold)


def cost_log(spark, sf_dir) -> DataFrame:
    """step, seconds, rows of the main steps of one run, and counters: links of each completion round, candidate pairs, merges."""
    study, rows = Study(spark, sf_dir), []
    steps = {
        "results": lambda: study.results, "knowledge base": lambda: study.kb, "links": lambda: study.links, "contexts": lambda: study.contexts("sibling"),
        "vectors": lambda: study.vectors("sibling", "concepts"), "tag vectors": study.tag_vectors, "candidate pairs": lambda: similarity.cosine_pairs(study.vectors("sibling", "concepts")),
        "merges": lambda: hac.dendrogram(study.vectors("sibling", "concepts")), "three stages": lambda: study.stages(RunConfig()),
    }
    for name, step in steps.items():
        begun = time.time()
        n = step().count()
        rows.append((name, round(time.time() - begun, 3), n))
    rounds = study.links.groupBy("round").count().orderBy("round").collect()
    rows += [(f"links of round {r['round']}", None, r["count"]) for r in rounds]
    return spark.createDataFrame(rows, "step string, seconds double, rows long")


def search(spark, sf_dir, text: str, k: int = 100, cfg: RunConfig | None = None) -> DataFrame:
    """Sections of an ad-hoc query: its top k results, grouped."""
    queries = spark.createDataFrame([(0, text.lower(), False)], "query_id long, query string, labelled boolean")
    study = Study(spark, sf_dir, queries, (cfg or RunConfig()).with_(top_k=k))
    return tri_stage.sections(study.run(cfg or RunConfig()), study.results, m=k, top_clusters=k)


def trace(study: Study, page_id: int, k: int = 10) -> DataFrame:
    """query_id, item_id, src, alt, fragments, text and ranked concepts of one page's image; only that page is parsed and linked."""
    mine = study.results.filter(F.col("page_id") == page_id)
    page = corpus.illustrated_pages(study.spark, study.sf_dir).filter(F.col("page_id") == page_id)
    options = {"window": study.cfg.window_tokens, "max_hits": study.cfg.max_query_hits, "list_rule": study.cfg.list_rule}
    found = html_context.contexts(mine, page, "sibling", study.titles if study.cfg.require_concept else None, **options)
    one = settle(found.withColumnsRenamed({"page_id": "item_id", "plain_text": "text"}), "trace")
    linked = linking.link_mentions(linking.detect_mentions(one.select("query_id", "item_id", "text"), study.kb), study.kb, study.links, "context")
    ranked = linking.rank_concepts(linking.cf_idf(linking.concept_frequency(linked), study.idf), k)
    lists = ranked.groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("rank", "concept_id", "weight"))).alias("concepts"))
    return one.join(lists, "query_id", "left").select("query_id", "item_id", "src", "alt", "fragments", "text", "concepts")


#: The word of the live query: two languages use it.
LIVE_WORD = "la"


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One query end to end: clusters by size with their concepts, the items they misplace, and the scores of the partition."""
    queries = corpus.labelled_queries(spark).filter(F.col("query") == LIVE_WORD)
    study = Study(spark, sf_dir, queries)
    done = settle(study.run(RunConfig()), "flagship")
    described = tri_stage.describe_clusters(done, study.vectors("sibling", "concepts"), study.kb, 10)
    lists = described.groupBy("query_id", "cluster_id").agg(F.array_sort(F.collect_list(F.struct("rank", "title"))).alias("concepts"))
    sizes = done.groupBy("query_id", "cluster_id").agg(F.count("*").alias("size"))
    wrong = metrics.misplaced(done, study.gold()).groupBy("query_id", "cluster_id").agg(F.array_sort(F.collect_list(F.struct("item_id", "label"))).alias("misplaced"))
    scores = metrics.scores(done, study.gold()).select("query_id", "purity", "inv_purity", "f1", "nmi")
    return sizes.join(lists, ["query_id", "cluster_id"], "left").join(wrong, ["query_id", "cluster_id"], "left").join(scores, "query_id")
