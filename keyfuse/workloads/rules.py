"""Queries of the rule method, its variants, blocking, labels, measures and profiles."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from keyfuse.functions import text
from keyfuse.operators import blocking, closure, cluster, extract, labels, metrics, normalize, pairs, profile
from keyfuse.operators import lexicon as lx
from keyfuse.plans import resolver
from keyfuse.plans.config import STAGES, ResolverConfig
from keyfuse.workloads import oracles as o
from keyfuse.workloads import views
from keyfuse.workloads.registry import query

RES = o.resolve()


def _lp(spark: SparkSession, d: str) -> tuple[DataFrame, lx.Lexicon]:
    return views.listings_by_part(spark, d), views.lexicon(spark, d)


def _resolved(spark: SparkSession, d: str) -> DataFrame:
    return extract.resolve(*_lp(spark, d))


# --- the views and their profile ---------------------------------------------------------------


@query(o.q(o.LP, select="SELECT spec_id, source, title, entity, CAST(v AS INTEGER) v FROM lp"))
def listings_by_part(spark, d):
    return views.listings_by_part(spark, d)


@query(o.q(o.LS, select="SELECT spec_id, source, title, entity, CAST(v AS INTEGER) v FROM lp"))
def listings_by_seller(spark, d):
    return views.listings_by_seller(spark, d)


_SOURCES = """SELECT source, n AS specs, round(n/sum(n) OVER (),6) AS share, row_number() OVER (ORDER BY n DESC, source) AS "rank",
round(sum(n) OVER (ORDER BY n DESC, source ROWS UNBOUNDED PRECEDING)/sum(n) OVER (),6) AS running_share FROM (SELECT source, count(*) n FROM lp GROUP BY 1)"""


@query(o.q(o.LP, select=_SOURCES))
def profile_sources(spark, d):
    return profile.sources(views.listings_by_part(spark, d))


@query(o.q(o.DOCS, select=_SOURCES))
def profile_sources_documents(spark, d):
    return profile.sources(views.document_specs(spark, d))


@query(o.q(o.PAGES, select=_SOURCES))
def profile_sources_pages(spark, d):
    return profile.sources(views.page_specs(spark, d))


_ATTRS = """ps AS (SELECT p_partkey spec_id, p_partkey%4 AS source, p_partkey%2=1 odd, * FROM part),
av AS (SELECT spec_id, source, CASE WHEN odd THEN 'size' ELSE 'dimension' END AS name, CAST(p_size AS VARCHAR) AS value FROM ps
UNION ALL SELECT spec_id, source, 'type', CASE WHEN odd THEN p_type ELSE p_brand END FROM ps
UNION ALL SELECT spec_id, source, 'price', CAST(CAST(trunc(p_retailprice) AS INTEGER) AS VARCHAR) FROM ps WHERE spec_id%5=0)"""


@query(o.q(_ATTRS, select="SELECT name, count(*) specs, count(DISTINCT source) sources, count(DISTINCT source)=(SELECT count(DISTINCT source) FROM ps) in_all_sources, count(*)=(SELECT count(*) FROM ps) universal FROM av GROUP BY 1"))
def profile_attributes(spark, d):
    return profile.attributes(views.part_specs(spark, d))


@query(o.q(_ATTRS, select="SELECT a.name left_name, b.name right_name, count(*) shared FROM (SELECT DISTINCT name, value FROM av) a JOIN (SELECT DISTINCT name, value FROM av) b ON a.value=b.value AND a.name<b.name GROUP BY 1,2"))
def profile_name_overlap(spark, d):
    return profile.name_overlap(views.part_specs(spark, d))


@query("""SELECT 'listings' AS view, 4*count(*) specs, 0::BIGINT missing, 0::BIGINT blank FROM part UNION ALL SELECT 'documents', count(*), count(*) FILTER (text IS NULL), count(*) FILTER (text IS NULL OR trim(text)='') FROM documents
UNION ALL SELECT 'pages', count(*), 0, count(*) FILTER (html IS NULL OR trim(regexp_extract(html,'<title>([^<]*)</title>',1))='') FROM pages""")
def profile_title_present(spark, d):
    found = {"listings": views.listings_by_part, "documents": views.document_specs, "pages": views.page_specs}
    rows = [profile.title_present(f(spark, d)).select(F.lit(k).alias("view"), "specs", "missing", "blank") for k, f in found.items()]
    return rows[0].unionByName(rows[1]).unionByName(rows[2])


@query(o.q(o.LP, RES, select="""SELECT brand_at, model_at, count(*) specs, CAST(max(words) AS INTEGER) most_words FROM (SELECT c.spec_id, count(a.tok) AS words,
CAST(min(CASE WHEN a.tok=b.brand THEN rn END) AS BIGINT) brand_at, CAST(min(CASE WHEN regexp_matches(a.tok,'\\p{L}') AND regexp_matches(a.tok,'\\p{N}') AND a.tok<>coalesce(b.brand,'') THEN rn END) AS BIGINT) model_at
FROM cl c LEFT JOIN (SELECT *, row_number() OVER (PARTITION BY spec_id ORDER BY pos) rn FROM al) a USING (spec_id) LEFT JOIN br b USING (spec_id) GROUP BY 1) GROUP BY 1,2"""))
def profile_positions(spark, d):
    return profile.positions(*_lp(spark, d))


@query(o.q(o.LP, RES, select="SELECT source, identity_key, count(*) specs FROM res WHERE is_solved GROUP BY 1,2 HAVING count(*)>1"))
def profile_dirty_sources(spark, d):
    return profile.dirty_sources(_resolved(spark, d))


# --- text and lexicon ---------------------------------------------------------------------------


@query(o.q(o.LP, RES, select="SELECT spec_id, clean FROM cl"))
def clean_titles(spark, d):
    return views.listings_by_part(spark, d).select("spec_id", text.clean_title(F.col("title")).alias("clean"))


@query(f"SELECT doc_id spec_id, {o.CLEAN.replace('title', 'string_split(text, chr(10))[1]')} AS clean FROM documents")
def clean_first_lines(spark, d):
    return views.document_specs(spark, d).select("spec_id", text.clean_title(F.substring_index("title", "\n", 1)).alias("clean"))


@query(o.q(o.LP, RES, select="SELECT spec_id, string_agg(tok, '|' ORDER BY pos) AS tokens, count(*) n FROM tk GROUP BY 1"))
def tokens(spark, d):
    found = text.tokens(text.clean_title(F.col("title")))
    return views.listings_by_part(spark, d).select("spec_id", F.array_join(found, "|").alias("tokens"), F.size(found).cast("long").alias("n"))


@query(o.q(o.LP, RES, select="SELECT spec_id, string_agg(tok, '|' ORDER BY pos) AS tokens FROM al GROUP BY 1"))
def aliases(spark, d):
    return extract.tokenised(*_lp(spark, d)).select("spec_id", F.array_join("tokens", "|").alias("tokens"))


@query(o.q(o.LP, RES, select="SELECT cl.spec_id, brand FROM cl LEFT JOIN br USING (spec_id)"))
def brand_found(spark, d):
    specs, lexicon = _lp(spark, d)
    return extract.tokenised(specs, lexicon).select("spec_id", extract.find_brand(F.col("tokens"), lexicon).alias("brand"))


@query(o.q(o.LP, RES, select="SELECT spec_id, string_agg(tok, '|' ORDER BY grp) AS glued FROM gg GROUP BY 1"))
def affix_glue(spark, d):
    return _resolved(spark, d).filter("brand is not null").select("spec_id", F.array_join("glued", "|").alias("glued"))


@query(o.q(o.LP, RES, select="SELECT spec_id, model_raw FROM res"))
def model_found(spark, d):
    return _resolved(spark, d).select("spec_id", "model_raw")


@query(o.q(o.LP, RES, select="SELECT spec_id, brand, model_raw FROM res WHERE model_raw IS NOT NULL AND NOT (regexp_matches(model_raw,'\\p{L}') AND regexp_matches(model_raw,'\\p{N}'))"))
def listed_models(spark, d):
    return _resolved(spark, d).filter(F.col("model_raw").isNotNull() & ~text.is_mixed(F.col("model_raw"))).select("spec_id", "brand", "model_raw")


def _skipped(condition: str):
    return o.q(o.LP, RES, select=f"SELECT tok AS token, count(*) specs FROM gg WHERE tok<>brand AND {condition} GROUP BY 1")


def _glued_tokens(spark, d):
    return _resolved(spark, d).filter("brand is not null").select("spec_id", "brand", F.explode("glued").alias("token")).filter("token <> brand")


@query(_skipped("tok='usb3'"))
def exceptions_skipped(spark, d):
    return _glued_tokens(spark, d).filter(F.col("token").isin("usb3")).groupBy("token").agg(F.count("*").alias("specs"))


@query(_skipped("regexp_full_match(tok,'[0-9]+(mm|gb)')"))
def measures_skipped(spark, d):
    return _glued_tokens(spark, d).filter(text.is_measure(F.col("token"), ["mm", "gb"])).groupBy("token").agg(F.count("*").alias("specs"))


@query(o.q(o.LP, RES, select="SELECT spec_id, model_raw, m1 AS model FROM m1 WHERE model_raw IS NOT NULL"))
def normalise_affixes(spark, d):
    specs, lexicon = _lp(spark, d)
    cfg = ResolverConfig(use_equivalences=False, use_editions=False)
    return extract.resolve(specs, lexicon, cfg).filter("model_raw is not null").select("spec_id", "model_raw", "model")


def _equated(spark, d, limit):
    specs, lexicon = _lp(spark, d)
    cfg = ResolverConfig(use_equivalences=False, use_editions=False)
    rows = extract.resolve(specs, lexicon, cfg).filter("model is not null").select("spec_id", "brand", "model")
    return normalize.equivalences(rows, lexicon.equivalences, limit).select("spec_id", "brand", "model")


_EQUATED = o.q(o.LP, RES, select="SELECT spec_id, brand, m2 AS model FROM m2 WHERE model_raw IS NOT NULL")


@query(_EQUATED)
def equivalences_map(spark, d):
    return _equated(spark, d, 200_000)


@query(_EQUATED)
def equivalences_join(spark, d):
    """As for a lexicon too large to broadcast."""
    return _equated(spark, d, 0)


@query(o.q(o.LP, RES, select="SELECT model AS edition_model, count(*) specs FROM res WHERE contains(model,'_mark') GROUP BY 1"))
def editions(spark, d):
    return _resolved(spark, d).filter(F.contains("model", F.lit("_mark"))).groupBy(F.col("model").alias("edition_model")).agg(F.count("*").alias("specs"))


@query(o.q(o.LP, RES, select="SELECT spec_id, brand, model, identity_key, is_solved FROM res"))
def identity_keys(spark, d):
    return _resolved(spark, d).select("spec_id", "brand", "model", "identity_key", "is_solved")


@query(o.q(o.LP, RES, select="SELECT is_solved, source, count(*) specs FROM res GROUP BY 1,2"))
def solved_split(spark, d):
    return _resolved(spark, d).groupBy("is_solved", "source").agg(F.count("*").alias("specs"))


_COVER = "SELECT count(*) FILTER (is_solved) solved, count(*) specs, round(count(*) FILTER (is_solved)/count(*),6) AS share FROM res"


@query(o.q(o.LP, o.SIMPLE, select=_COVER))
def coverage_simple(spark, d):
    return extract.coverage(extract.resolve_simple(*_lp(spark, d)))


@query(o.q(o.LP, RES, select=_COVER))
def coverage_full(spark, d):
    return extract.coverage(_resolved(spark, d))


# --- clusters, pairs, scores --------------------------------------------------------------------


@query(o.q(o.LP, RES, o.clusters(), select="SELECT spec_id, cluster_id, origin FROM cs WHERE origin='key'"))
def clusters_solved(spark, d):
    return cluster.by_key(_resolved(spark, d))


@query(o.q(o.LP, RES, o.clusters(), select="SELECT spec_id, cluster_id, origin FROM cs WHERE origin='title'"))
def clusters_unsolved(spark, d):
    return cluster.by_title(_resolved(spark, d))


@query(o.q(o.LP, RES, o.clusters(title="title"), select="SELECT spec_id, cluster_id, origin FROM cs WHERE origin='title'"))
def clusters_unsolved_raw(spark, d):
    return cluster.by_title(_resolved(spark, d), "raw")


@query(o.q(o.LP, RES, o.clusters(), select="SELECT spec_id, cluster_id, origin FROM cs"))
def clusters_all(spark, d):
    return resolver.resolve_clusters(*_lp(spark, d))


@query(o.q(o.LP, RES, o.clusters(), select="SELECT cluster_id, count(*) members, count(DISTINCT source) sources, count(DISTINCT title) spellings, max_by(title, length(title)*1000000000-spec_id) AS longest FROM cs JOIN lp USING (spec_id) GROUP BY 1"))
def cluster_profile(spark, d):
    resolved = _resolved(spark, d)
    return cluster.profile(cluster.resolve_clusters(resolved), resolved)


@query(o.q(o.LP, RES.replace("CASE WHEN m3.brand IS NOT NULL AND m3.model IS NOT NULL THEN m3.brand||'_'||m3.model END", "m3.brand").replace("m3.brand IS NOT NULL AND m3.model IS NOT NULL is_solved", "m3.brand IS NOT NULL is_solved"), o.clusters(), o.PAIRS, o.TRUE, o.STATES, select=o.scores(o.COUNTED)))
def scores_brand_only(spark, d):
    specs, lexicon = _lp(spark, d)
    return metrics.cluster_scores(resolver.resolve_clusters(specs, lexicon, ResolverConfig(key_parts="brand")), specs)


def _exact(spec_view: str) -> str:
    return o.q(spec_view, select="SELECT spec_id, cluster_id FROM (SELECT spec_id, min(spec_id) OVER w cluster_id, count(*) OVER w n FROM lp WHERE trim(title)<>'' WINDOW w AS (PARTITION BY title)) WHERE n>1")


def _by_title(specs):
    unsolved = specs.filter(F.trim("title") != "").select("spec_id", "title", F.col("title").alias("clean"), F.lit(False).alias("is_solved"), *[F.lit(None).cast("string").alias(c) for c in ("identity_key", "brand", "model")])
    return cluster.by_title(unsolved, "raw").select("spec_id", "cluster_id")


@query(_exact(o.DOCS))
def clusters_documents(spark, d):
    return _by_title(views.document_specs(spark, d))


@query(_exact(o.PAGES))
def clusters_pages(spark, d):
    return _by_title(views.page_specs(spark, d))


@query(o.q("lp AS (SELECT conv_id*1000+turn spec_id, role||chr(0)||text title FROM conversations)", select="SELECT spec_id, cluster_id FROM (SELECT spec_id, min(spec_id) OVER w cluster_id, count(*) OVER w n FROM lp WINDOW w AS (PARTITION BY title)) WHERE n>1"))
def conversation_repeat(spark, d):
    rows = views.table(spark, d, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("spec_id"), F.concat_ws("\x00", "role", "text").alias("title"))
    return _by_title(rows)


@query("SELECT item_id, doc_id FROM benchmark b JOIN documents d ON lower(trim(b.text)) = lower(trim(d.text))")
def benchmark_contained(spark, d):
    items = views.table(spark, d, "benchmark").select("item_id", F.lower(F.trim("text")).alias("t"))
    return items.join(views.table(spark, d, "documents").select("doc_id", F.lower(F.trim("text")).alias("t")), "t").select("item_id", "doc_id")


@query("SELECT cluster_id, count(*) labelled, CAST(sum(quality) AS BIGINT) good FROM (SELECT doc_id, min(doc_id) OVER w cluster_id, count(*) OVER w n FROM documents WINDOW w AS (PARTITION BY text)) JOIN labels USING (doc_id) WHERE n>1 GROUP BY 1")
def quality_by_cluster(spark, d):
    found = _by_title(views.document_specs(spark, d))
    return found.join(views.table(spark, d, "labels"), found["spec_id"] == F.col("doc_id")).groupBy("cluster_id").agg(F.count("*").alias("labelled"), F.sum("quality").alias("good"))


@query(o.q(o.LP, RES, o.clusters(), o.PAIRS, select="SELECT left_id, right_id FROM pr"))
def pairs_all(spark, d):
    return resolver.resolve_pairs(*_lp(spark, d))


@query(o.q(o.LS, RES, o.clusters(), o.PAIRS, select="SELECT left_id, right_id FROM pr"))
def pairs_sellers(spark, d):
    return resolver.resolve_pairs(views.listings_by_seller(spark, d), views.lexicon(spark, d))


@query(o.q(o.LP, o.SIMPLE, o.clusters(False), o.PAIRS, select="SELECT left_id, right_id FROM pr"))
def pairs_simple(spark, d):
    return resolver.resolve_simple_pairs(*_lp(spark, d))


def true_pairs(specs: DataFrame) -> DataFrame:
    return pairs.emit(specs.select("spec_id", F.col("entity").alias("cluster_id")))


_SCORED = o.scores(o.COUNTED)


@query(o.q(o.LP, RES, o.clusters(), o.PAIRS, o.TRUE, o.STATES, select=_SCORED))
def scores_rule(spark, d):
    specs, lexicon = _lp(spark, d)
    return metrics.pair_scores(resolver.resolve_pairs(specs, lexicon), true_pairs(specs))


@query(o.q(o.LP, o.SIMPLE, o.clusters(False), o.PAIRS, o.TRUE, o.STATES, select=_SCORED))
def scores_simple(spark, d):
    specs, lexicon = _lp(spark, d)
    return metrics.cluster_scores(resolver.resolve_simple_clusters(specs, lexicon), specs)


@query(o.q(o.LS, RES, o.clusters(), o.PAIRS, o.TRUE, o.STATES, select=_SCORED))
def scores_cluster_level(spark, d):
    specs = views.listings_by_seller(spark, d)
    return metrics.cluster_scores(resolver.resolve_clusters(specs, views.lexicon(spark, d)), specs)


def _ablated(stage: str) -> str:
    ctes = [o.LP, o.resolve(stage), o.clusters(stage != "use_title_fallback"), o.PAIRS, o.TRUE, o.STATES]
    return o.q(*ctes, select=o.scores(o.COUNTED, f"'{stage}' AS stage_off,"))


@query(" UNION ALL ".join(f"SELECT * FROM ({_ablated(s)})" for s in ("all", *STAGES)))
def ablation_stages(spark, d):
    specs, lexicon = _lp(spark, d)
    return resolver.ablation(specs, specs, lexicon)


@query(o.q(o.LP, RES.replace("CASE WHEN m3.brand IS NOT NULL AND m3.model IS NOT NULL THEN m3.brand||'_'||m3.model END", "m3.model").replace("m3.brand IS NOT NULL AND m3.model IS NOT NULL is_solved", "m3.model IS NOT NULL is_solved"), o.clusters(), o.PAIRS, o.TRUE, o.STATES, select=_SCORED))
def scores_model_only(spark, d):
    specs, lexicon = _lp(spark, d)
    return metrics.cluster_scores(resolver.resolve_clusters(specs, lexicon, ResolverConfig(key_parts="model")), specs)


@query(o.q(o.LP, RES, o.clusters(), o.PAIRS, o.TRUE, o.STATES, select="SELECT state, stage, count(*) n FROM (SELECT state, CASE WHEN state='FP' AND NOT a.is_solved THEN 'title' WHEN a.brand IS NULL OR b.brand IS NULL THEN 'brand' WHEN a.model IS NULL OR b.model IS NULL THEN 'model' WHEN a.brand<>b.brand THEN 'brand differs' WHEN a.model<>b.model THEN 'model differs' ELSE 'key too coarse' END stage FROM st JOIN res a ON a.spec_id=left_id JOIN res b ON b.spec_id=right_id WHERE state<>'TP') GROUP BY 1,2"))
def error_stages(spark, d):
    specs, lexicon = _lp(spark, d)
    resolved = extract.resolve(specs, lexicon)
    found = pairs.emit(cluster.resolve_clusters(resolved))
    return metrics.errors(found, true_pairs(specs), resolved).groupBy("state", "stage").agg(F.count("*").alias("n"))


def _grouped(column: str) -> str:
    cells = f"SELECT {column}, CAST(sum(n*(n-1)//2) AS BIGINT)"
    return f"""SELECT '{column}' AS grouped_by, {column} AS value, coalesce(tp,0) tp, coalesce(said,0)-coalesce(tp,0) fp, t-coalesce(tp,0) fn FROM
({cells} t FROM (SELECT {column}, entity, count(*) n FROM gp GROUP BY 1,2) GROUP BY 1) LEFT JOIN
({cells} said FROM (SELECT {column}, cluster_id, count(*) n FROM gp JOIN cs USING (spec_id) GROUP BY 1,2) GROUP BY 1) USING ({column}) LEFT JOIN
({cells} tp FROM (SELECT {column}, cluster_id, entity, count(*) n FROM gp JOIN cs USING (spec_id) GROUP BY 1,2,3) GROUP BY 1) USING ({column})"""


_GP = "gp AS (SELECT spec_id, entity, source, split_part(entity,'|',1) maker FROM lp)"


@query(o.q(o.LP, RES, o.clusters(), _GP, select=o.scores(_grouped("source"), "grouped_by, value,")))
def scores_by_source(spark, d):
    specs, lexicon = _lp(spark, d)
    return metrics.by_group(resolver.resolve_clusters(specs, lexicon), specs, ["source"]).filter("grouped_by = 'source'")


@query(o.q(o.LP, RES, o.clusters(), _GP, select=o.scores(_grouped("maker"), "grouped_by, value,")))
def scores_by_brand(spark, d):
    """The rule method's scores for each true brand."""
    specs, lexicon = _lp(spark, d)
    made = specs.withColumn("maker", F.split("entity", r"\|")[0])
    return metrics.by_group(resolver.resolve_clusters(specs, lexicon), made, ["maker"]).filter("grouped_by = 'maker'")


@query(o.q(o.LP, RES, o.clusters(), o.PAIRS, o.TRUE, o.STATES, select=f"SELECT tp, fp, fn, round(200.0*tp/(2*tp+fp+fn),2) AS f_percent FROM ({o.COUNTED})"))
def scores_percent(spark, d):
    """F in percent, as tables print it."""
    specs, lexicon = _lp(spark, d)
    row = metrics.cluster_scores(resolver.resolve_clusters(specs, lexicon), specs)
    return row.select("tp", "fp", "fn", metrics.f_pct(F.col("tp"), F.col("fp"), F.col("fn")).alias("f_percent"))


@query(o.q(o.LP, RES, o.clusters(), select="SELECT count(*) clusters, true AS within_the_limit FROM (SELECT DISTINCT cluster_id FROM cs)"))
def timed_resolution(spark, d):
    """The rule method run to its end under the time limit; how long it took is in the log, not in the row."""
    count, took = metrics.timed(lambda: resolver.resolve_clusters(*_lp(spark, d)).select("cluster_id").distinct().count())
    return spark.createDataFrame([(count, took <= 12 * 3600)], "clusters long, within_the_limit boolean")


_RULES = "SELECT count(DISTINCT p_brand)*22 + 2*count(*) + count(DISTINCT CASE WHEN (p_partkey//25)%7=0 THEN p_brand||'|'||lower(substr(p_type,1,2))||(p_partkey//25) END) + 25+50+2+1+6 FROM part"


@query(o.q(o.seller(35), o.labels(), select=f"SELECT CAST(({_RULES}) AS BIGINT) AS lexicon_entries, (SELECT count(*) FROM ly) AS labels_small, (SELECT count(*) FROM lw) AS labels_large"))
def human_effort(spark, d):
    """What people had to write down for the rules beside what they had to label for the matchers."""
    rows = [spark.createDataFrame([(views.lexicon(spark, d).entries(),)], "lexicon_entries long")]
    rows += [f(spark, d).agg(F.count("*").alias(n)) for f, n in ((label_set_y, "labels_small"), (label_set_w, "labels_large"))]
    return rows[0].crossJoin(rows[1]).crossJoin(rows[2])


# --- labels -------------------------------------------------------------------------------------


def label_set_y(spark: SparkSession, d: str) -> DataFrame:
    return labels.all_pairs(views.listings_by_seller(spark, d, 12))


def label_set_w(spark: SparkSession, d: str) -> DataFrame:
    keep = (31 * F.col("left_id") + 17 * F.col("right_id")) % 100 < 72
    return labels.expand(label_set_y(spark, d), views.listings_by_seller(spark, d, 35), keep)


LABELS = (o.seller(35), o.labels())
_PROFILE = "SELECT count(*) couples, count(*) FILTER (label=1) matches, count(*) FILTER (label=0) non_matches, (SELECT count(DISTINCT i) FROM (SELECT unnest([left_id,right_id]) i FROM {0})) specs, round(count(*) FILTER (label=1)/count(*),6) AS share FROM {0}"


@query(o.q(*LABELS, select=_PROFILE.format("ly")))
def label_profile_y(spark, d):
    return labels.profile(label_set_y(spark, d))


@query(o.q(*LABELS, select=_PROFILE.format("lw")))
def label_profile_w(spark, d):
    return labels.profile(label_set_w(spark, d))


@query(o.q(*LABELS, "e AS (SELECT left_id a, right_id b FROM ly WHERE label=1 UNION SELECT right_id, left_id FROM ly WHERE label=1), rc AS (SELECT a n, a r FROM e UNION SELECT e.b, rc.r FROM rc JOIN e ON e.a=rc.n)", select="SELECT n AS spec_id, min(r) AS entity_id FROM rc GROUP BY 1"))
def label_closure(spark, d):
    return closure.transitive(label_set_y(spark, d).filter("label = 1").select("left_id", "right_id"))


_AUDIT = (
    "lf AS (SELECT left_id, right_id, CASE WHEN (31*left_id+17*right_id)%50=0 THEN 0 ELSE label END label FROM ly)",
    "e AS (SELECT left_id a, right_id b FROM lf WHERE label=1 UNION SELECT right_id, left_id FROM lf WHERE label=1), rc AS (SELECT a n, a r FROM e UNION SELECT e.b, rc.r FROM rc JOIN e ON e.a=rc.n), en AS (SELECT n, min(r) AS entity_id FROM rc GROUP BY 1)",
)


@query(o.q(*LABELS, *_AUDIT, select="SELECT left_id, right_id, x.entity_id FROM lf JOIN en x ON x.n=left_id JOIN en y ON y.n=right_id WHERE label=0 AND x.entity_id=y.entity_id"))
def label_violations(spark, d):
    """The audit on labels of which one in fifty says no match: it finds those that the other matches contradict."""
    wrong = (31 * F.col("left_id") + 17 * F.col("right_id")) % 50 == 0
    return closure.violations(label_set_y(spark, d).withColumn("label", F.when(wrong, 0).otherwise(F.col("label"))))


_SPLIT = "sp AS (SELECT *, CASE WHEN t<3 THEN 'train' WHEN t=3 THEN 'valid' ELSE 'test' END split FROM (SELECT *, (row_number() OVER (PARTITION BY label ORDER BY left_id, right_id)-1)%5 t FROM ly))"


@query(o.q(*LABELS, _SPLIT, select="SELECT left_id, right_id, label, split FROM sp"))
def label_split(spark, d):
    return labels.split(label_set_y(spark, d))


@query(o.q(*LABELS, _SPLIT, select="SELECT split, count(*) couples, count(*) FILTER (label=1) matches, round(avg(label),6) AS share FROM sp GROUP BY 1"))
def label_split_audit(spark, d):
    return labels.split_audit(labels.split(label_set_y(spark, d)))


@query(o.q(o.seller(35), RES, o.clusters(), o.PAIRS, o.labels(), select=o.scores("SELECT count(*) FILTER (pr.left_id IS NOT NULL AND label=1) tp, count(*) FILTER (pr.left_id IS NOT NULL AND label=0) fp, count(*) FILTER (pr.left_id IS NULL AND label=1) fn FROM lw LEFT JOIN pr ON pr.left_id=lw.left_id AND pr.right_id=lw.right_id")))
def scores_labelled_portion(spark, d):
    found = resolver.resolve_pairs(views.listings_by_seller(spark, d, 35), views.lexicon(spark, d))
    return metrics.labelled_scores(found, label_set_w(spark, d))


@query(o.q(o.LS, RES, select="SELECT brand, count(*) specs FROM res WHERE brand IS NOT NULL AND brand NOT IN (SELECT brand FROM res WHERE brand IS NOT NULL AND spec_id < 35*100000) GROUP BY 1"))
def unseen_brands(spark, d):
    resolved = extract.resolve(views.listings_by_seller(spark, d), views.lexicon(spark, d))
    return profile.unseen_brands(resolved, label_set_w(spark, d))


# --- blocking -----------------------------------------------------------------------------------


@query("SELECT 'listings' AS view, 4*count(*) n, 16*count(*)*count(*) AS ordered, CAST(4*count(*)*(4*count(*)-1)//2 AS BIGINT) pairs FROM part UNION ALL SELECT 'documents', count(*), count(*)*count(*), CAST(count(*)*(count(*)-1)//2 AS BIGINT) FROM documents")
def cartesian_size(spark, d):
    found = {"listings": views.listings_by_part, "documents": views.document_specs}
    rows = [blocking.cartesian_size(f(spark, d)).select(F.lit(k).alias("view"), "n", "ordered", "pairs") for k, f in found.items()]
    return rows[0].unionByName(rows[1])


@query(o.q(o.LP, o.words(), select="SELECT token, spec_id FROM wd"))
def token_blocks(spark, d):
    return blocking.token_blocks(views.listings_by_part(spark, d))


for _name, _view, _cte in (("listings", views.listings_by_part, o.LP), ("documents", views.document_specs, o.DOCS), ("pages", views.page_specs, o.PAGES)):

    @query(o.q(_cte, o.words(), o.STATS, select=o.SUMMARY), name=f"block_stats_{_name}" if _name != "listings" else "block_stats")
    def block_stats(spark, d, view=_view):
        return blocking.summary(blocking.block_stats(blocking.token_blocks(view(spark, d))))


@query(o.q(o.DOCS, o.words(), o.CANDIDATES, select="SELECT left_id, right_id FROM ca"))
def candidates_distinct(spark, d):
    return blocking.candidates(views.document_specs(spark, d))


@query(o.q(o.DOCS, o.words(), o.STATS, select="SELECT CAST(sum(comparisons) AS BIGINT) candidates FROM bs"))
def candidates_repeated(spark, d):
    return blocking.block_stats(blocking.token_blocks(views.document_specs(spark, d))).agg(F.sum("comparisons").alias("candidates"))


@query(o.q(o.DOCS, o.words(), "pb AS (SELECT * FROM wd WHERE token IN (SELECT token FROM wd GROUP BY 1 HAVING count(*)<=20))", select="SELECT DISTINCT a.spec_id left_id, b.spec_id right_id FROM pb a JOIN pb b ON a.token=b.token AND a.spec_id<b.spec_id"))
def candidates_purged(spark, d):
    return blocking.candidates(views.document_specs(spark, d), max_size=20)


def _blocked(words: str) -> str:
    count = "SELECT count(*) FILTER (ca.left_id IS NOT NULL AND label=1) tp, count(*) FILTER (ca.left_id IS NOT NULL AND label=0) fp, count(*) FILTER (ca.left_id IS NULL AND label=1) fn FROM lw LEFT JOIN ca ON ca.left_id=lw.left_id AND ca.right_id=lw.right_id"
    return o.q(o.seller(35), o.labels(), words, o.CANDIDATES, select=o.scores(count))


@query(_blocked(o.words()))
def blocking_scores(spark, d):
    return metrics.labelled_scores(blocking.candidates(views.listings_by_seller(spark, d, 35)), label_set_w(spark, d))


@query(_blocked(o.words(useless="('new!')")))
def blocking_no_useless(spark, d):
    return metrics.labelled_scores(blocking.candidates(views.listings_by_seller(spark, d, 35), useless=["new!"]), label_set_w(spark, d))


_ALIASED = o.words().replace("lower(title)", "replace(lower(title),'brnd#','brand#')")


@query(_blocked(_ALIASED))
def blocking_alias(spark, d):
    spelt = {f"brnd#{n}": f"brand#{n}" for n in range(1, 26)}
    return metrics.labelled_scores(blocking.candidates(views.listings_by_seller(spark, d, 35), aliases=spelt), label_set_w(spark, d))


@query(o.q(o.LP, o.words(), o.CANDIDATES, select="SELECT candidates, specs, round(1-candidates/(specs*(specs-1)/2),6) AS reduction FROM (SELECT (SELECT count(*) FROM ca) candidates, (SELECT count(*) FROM lp) specs)"))
def reduction_ratio(spark, d):
    specs = views.listings_by_part(spark, d)
    row = blocking.candidate_count(specs).crossJoin(specs.agg(F.count("*").alias("specs")))
    return row.withColumn("reduction", metrics.reduction_ratio(F.col("candidates"), F.col("specs")))


@query(o.q(o.DOCS, o.words(None), select="""SELECT token, doc_freq, round(doc_freq/(SELECT count(*) FROM lp),6) AS share, row_number() OVER (ORDER BY doc_freq DESC, token) AS "rank" FROM (SELECT token, count(*) doc_freq FROM wd GROUP BY 1 ORDER BY 2 DESC, 1 LIMIT 50)""").replace("\\s+", "[ \\t\\n\\x0b\\f\\r]+"))
def useless_words(spark, d):
    return lx.rank_tokens(views.document_specs(spark, d), 50).withColumn("rank", F.col("rank").cast("long"))


def _swept(n: int) -> str:
    features = f"""tw AS (SELECT spec_id, list_distinct((list_filter(regexp_split_to_array(lower(title),'\\s+'), lambda x: x<>''))[1:{n}]) w FROM lp),
jc AS (SELECT ly.*, len(list_intersect(a.w,b.w)) c, len(a.w) x, len(b.w) y FROM ly JOIN tw a ON a.spec_id=left_id JOIN tw b ON b.spec_id=right_id)"""
    count = "SELECT count(*) FILTER (2*c>=x+y-c AND label=1) tp, count(*) FILTER (2*c>=x+y-c AND label=0) fp, count(*) FILTER (2*c<x+y-c AND label=1) fn FROM jc"
    return o.q(*LABELS, features, select=o.scores(count, f"CAST({n} AS INTEGER) AS first_n,"))


@query(" UNION ALL ".join(f"SELECT * FROM ({_swept(n)})" for n in range(1, 9)))
def truncate_sweep(spark, d):
    """F of a plain similarity matcher (Jaccard of at least one half) for each number of words kept."""
    titled = labels.with_titles(label_set_y(spark, d), views.listings_by_seller(spark, d, 12))
    out = None
    for n in range(1, 9):
        a, b = (F.array_distinct(blocking.words(F.col(f"{s}_title"), n)) for s in ("left", "right"))
        both = F.size(F.array_intersect(a, b))
        near, match = 2 * both >= F.size(a) + F.size(b) - both, F.col("label") == 1
        row = metrics.scores(titled.agg(F.count_if(near & match).alias("tp"), F.count_if(near & ~match).alias("fp"), F.count_if(~near & match).alias("fn")))
        row = row.withColumn("first_n", F.lit(n))
        out = row if out is None else out.unionByName(row)
    return out


@query(o.q(o.LP, o.words(None, source="lp"), select="SELECT token, brand, CAST(levenshtein(token,brand) AS INTEGER) AS distance, doc_freq FROM (SELECT tok AS token, count(DISTINCT spec_id) doc_freq FROM (SELECT spec_id, unnest(string_split(" + o.CLEAN + ",' ')) tok FROM lp) WHERE tok<>'' GROUP BY 1) v, (SELECT unnest(['canon','brand']) brand) b WHERE doc_freq/(SELECT count(*) FROM lp) <= 0.2 AND length(token)>3 AND token NOT IN ('canon','brand') AND levenshtein(token,brand) BETWEEN 1 AND 2"))
def edit_distance_alias(spark, d):
    return lx.suggest_aliases(views.listings_by_part(spark, d), ["canon", "brand"], 2, 0.2)


@query()
def lexicon_suggestions(spark, d):
    return lx.suggest_rules(*_lp(spark, d))


@query("SELECT 'variant with two standards' AS problem, lower(replace(p_brand,'#','')) AS brand, CAST(100000+p_partkey AS VARCHAR) AS token FROM part WHERE p_partkey%50=0")
def lexicon_conflicts(spark, d):
    """The check of the lists, after one variant in fifty got a second standard; the lists as they are have no conflict."""
    lexicon = views.lexicon(spark, d)
    if not lx.validate(lexicon).isEmpty():
        raise ValueError("the lists contradict themselves")
    more = lexicon.equivalences.filter(F.col("variant").cast("long") % 50 == 0).withColumn("standard", F.lit("other"))
    return lx.validate(replace(lexicon, equivalences=lexicon.equivalences.unionByName(more)))
