"""Category directory: import, navigation, search in a part, inclusion marking and what is built on it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from linkloom.catalog import query
from linkloom.functions import oracle as O
from linkloom.functions import text as T
from linkloom.operators.graph import scores
from linkloom.operators.keywords import keyword_table, kw_sql
from linkloom.sources.tables import cut, table

# -- geography: World > region > nation, customers listed under nations ------------------------------------------------------------------


def geo_edges(spark: SparkSession, sf: str) -> DataFrame:
    r, n = table(spark, sf, "region"), table(spark, sf, "nation")
    top = r.select(F.lit("World").alias("parent"), F.col("r_name").alias("child"))
    return top.unionByName(n.join(r, F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("r_name").alias("parent"), F.concat(F.lit("n:"), "n_name").alias("child")))


GEO = "ge as (select 'World' parent, r_name child from region union all select r_name, 'n:' || n_name from nation join region on n_regionkey = r_regionkey)"


def subtree(edges: DataFrame, root: str, limit: int = 1000) -> DataFrame:
    """(node, depth, path) of a root and all below it, by levels.  More than ``limit`` levels are an error: the edges make a cycle."""
    spark = edges.sparkSession
    out = front = spark.createDataFrame([(root, 0, root)], "node string, depth int, path string")
    for k in range(1, limit + 1):
        front = cut(edges.join(front, F.col("parent") == F.col("node")).select(F.col("child").alias("node"), F.lit(k).alias("depth"), F.concat("path", F.lit(" > "), "child").alias("path")))
        if front.isEmpty():
            return out
        out = out.unionByName(front)
    raise ValueError(f"more than {limit} levels below {root}")


_SUB = "t(node, depth, path) as (select 'World', 0, 'World' union all select child, depth + 1, path || ' > ' || child from t join ge on parent = node)"


@query("directory_import_subtree", f"with recursive {GEO}, {_SUB} select node, depth, path from t")
def import_subtree(spark: SparkSession, sf: str) -> DataFrame:
    return subtree(geo_edges(spark, sf), "World")


@query("directory_recursive_sql", f"with recursive {GEO}, {_SUB} select depth, count(*) n from t group by depth")
def recursive_sql(spark: SparkSession, sf: str) -> DataFrame:
    """The same by a recursive query."""
    geo_edges(spark, sf).createOrReplaceTempView("linkloom_geo")
    return spark.sql("with recursive t(node, depth) as (select 'World', 0 union all select child, depth + 1 from t join linkloom_geo on parent = node) select depth, count(*) n from t group by depth")


@query("directory_listing_text", f"with w as (select 'n:' || n_name category, c_custkey id, unnest({O.WORDS.format('c_name || chr(32) || c_mktsegment')}) term from customer join nation on c_nationkey = n_nationkey) select term, category, count(distinct id) listed from w group by term, category")
def listing_text(spark: SparkSession, sf: str) -> DataFrame:
    """Words of titles and descriptions of what a category lists, as a kind of link text."""
    c = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    w = c.select(F.concat(F.lit("n:"), "n_name").alias("category"), "c_custkey", F.explode(T.words(F.concat_ws(" ", "c_name", "c_mktsegment"))).alias("term"))
    return w.groupBy("term", "category").agg(F.countDistinct("c_custkey").alias("listed"))


@query("directory_navigate", f"with {GEO} select n.node, (select count(*) from ge where parent = n.node) children, (select string_agg(parent, ',' order by parent) from ge where child = n.node) parents from (select parent node from ge union select child from ge) n")
def navigate(spark: SparkSession, sf: str) -> DataFrame:
    e = geo_edges(spark, sf)
    nodes = e.select(F.col("parent").alias("node")).union(e.select("child")).distinct()
    kids = e.groupBy(F.col("parent").alias("node")).agg(F.count(F.lit(1)).alias("children"))
    up = e.groupBy(F.col("child").alias("node")).agg(F.array_join(F.sort_array(F.collect_list("parent")), ",").alias("parents"))
    return nodes.join(kids, "node", "left").join(up, "node", "left").select("node", F.coalesce("children", F.lit(0)).alias("children"), "parents")


@query("directory_search_in_part", "select c_custkey id from customer join nation on c_nationkey = n_nationkey join region on n_regionkey = r_regionkey where r_name = 'ASIA' and c_mktsegment = (select min(c_mktsegment) from customer)")
def search_in_part(spark: SparkSession, sf: str) -> DataFrame:
    """Listed customers under one region whose text has a word."""
    below = subtree(geo_edges(spark, sf), "ASIA").select("node")
    c = table(spark, sf, "customer").join(table(spark, sf, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).withColumn("node", F.concat(F.lit("n:"), "n_name"))
    word = table(spark, sf, "customer").agg(F.min("c_mktsegment").alias("w"))
    return c.join(below, "node", "left_semi").join(F.broadcast(word), F.col("c_mktsegment") == F.col("w")).select(F.col("c_custkey").alias("id"))


# -- facets of parts: categories that overlap and contain each other ---------------------------------------------------------------------


def facet_members(spark: SparkSession, sf: str) -> DataFrame:
    """(cat, id): brand, type and both words of the name of each part."""
    p = table(spark, sf, "part")
    cats = F.array_distinct(F.concat(F.array(F.concat(F.lit("b:"), "p_brand"), F.concat(F.lit("t:"), "p_type")), F.transform(F.split("p_name", " "), lambda x: F.concat(F.lit("w:"), x))))
    return p.select(F.explode(cats).alias("cat"), F.col("p_partkey").alias("id"))


THETA = 15


def facet_edges(spark: SparkSession, sf: str, theta: int = THETA) -> DataFrame:
    """(parent, child, share): at least theta per cent of the child's parts are in the parent."""
    m = facet_members(spark, sf)
    n = m.groupBy("cat").agg(F.count(F.lit(1)).alias("n"))
    both = m.select(F.col("cat").alias("parent"), "id").join(m.select(F.col("cat").alias("child"), "id"), "id").where("parent <> child").groupBy("parent", "child").agg(F.count(F.lit(1)).alias("c"))
    e = both.join(n.withColumnRenamed("cat", "child"), "child").where(f"c * 100 >= n * {theta}")
    return e.select("parent", "child", F.expr("c * 1000 div n").alias("share"))


FACET = f"""fm as (select distinct cat, id from (select 'b:' || p_brand cat, p_partkey id from part union all select 't:' || p_type, p_partkey from part union all select 'w:' || unnest(string_split(p_name, ' ')), p_partkey from part)),
fn as (select cat, count(*) n from fm group by cat),
fe as (select parent, child, c * 1000 // n share from (select a.cat parent, b.cat child, count(*) c from fm a join fm b using (id) where a.cat <> b.cat group by a.cat, b.cat) join fn on cat = child where c * 100 >= n * {THETA})"""


@query("directory_facet_graph", f"with {FACET} select parent, child, share from fe")
def facet_graph(spark: SparkSession, sf: str) -> DataFrame:
    return facet_edges(spark, sf)


@query("directory_mentions_url", f"with {FACET} select id, string_agg(cat, ',' order by cat) cats from fm group by id")
def mentions_url(spark: SparkSession, sf: str) -> DataFrame:
    return facet_members(spark, sf).groupBy("id").agg(F.array_join(F.sort_array(F.collect_set("cat")), ",").alias("cats"))


@query("directory_mentions_subcategory", f"with {FACET} select child, count(*) n, string_agg(parent, ',' order by parent) parents from fe group by child")
def mentions_sub(spark: SparkSession, sf: str) -> DataFrame:
    g = facet_edges(spark, sf).groupBy("child").agg(F.sort_array(F.collect_list("parent")).alias("p"))
    return g.select("child", F.size("p").cast("long").alias("n"), F.array_join("p", ",").alias("parents"))


def mark_inclusion(edges: DataFrame, limit: int = 100_000) -> DataFrame:
    """(parent, child, share, is_inclusion, round): which edges can stand for set inclusion, so that marked edges make no cycle.

    A category all of whose edges from above are decided has its edges downward marked.  When only cyclic cores are left, a category that comes before
    all its open neighbours (by fewest open edges from above, the weakest of these, its name) loses that weakest edge, and marking goes on: many categories
    in one round, but no two neighbours.  An edge is marked only when its parent is free, so marked edges follow the order in which categories become free.
    Every round decides an edge at least; more than ``limit`` rounds are an error, never an unfinished result.
    """
    open_, done, k = cut(edges.select("parent", "child", "share")), None, 0
    while not open_.isEmpty():
        k += 1
        if k > limit:
            raise RuntimeError(f"edges are open after {limit} rounds")
        held = open_.select(F.col("child").alias("parent")).distinct()
        free = open_.join(held, "parent", "left_anti")
        if not free.isEmpty():
            now = free.withColumn("is_inclusion", F.lit(True))
        else:
            own = open_.groupBy("child").agg(F.count(F.lit(1)).alias("ins"), F.min(F.struct("share", "parent")).alias("weak"))
            key = own.select(F.col("child").alias("node"), F.struct("ins", F.col("weak.share").alias("share"), F.col("child").alias("name")).alias("key"), F.col("weak.parent").alias("weakest"))
            both = open_.select(F.col("parent").alias("x"), F.col("child").alias("y"))
            near = both.unionByName(both.select(F.col("y").alias("x"), F.col("x").alias("y")))
            least = near.join(key.select(F.col("node").alias("y"), "key"), "y").groupBy(F.col("x").alias("node")).agg(F.min("key").alias("near"))
            cutoff = key.join(least, "node", "left").where("near is null or key < near").select(F.col("weakest").alias("parent"), F.col("node").alias("child"))
            now = open_.join(cutoff, ["parent", "child"], "left_semi").withColumn("is_inclusion", F.lit(False))
        now = cut(now.withColumn("round", F.lit(k)))
        done = now if done is None else done.unionByName(now)
        open_ = cut(open_.join(now, ["parent", "child"], "left_anti"))
        if k % 8 == 0:
            done = cut(done)
    return done if done is not None else edges.select("parent", "child", "share").limit(0).withColumns({"is_inclusion": F.lit(True), "round": F.lit(0)})


def mark_on_driver(edges: DataFrame) -> DataFrame:
    """The same rounds for a category graph of a checked size: the graph is the directory's, not the corpus's, and each round is tiny."""
    open_ = {(r.parent, r.child): r.share for r in edges.select("parent", "child", "share").collect()}
    out, k = [], 0
    while open_:
        k += 1
        into: dict[str, list] = {}
        for (p, c), share in open_.items():
            into.setdefault(c, []).append((share, p))
        now = [(e, True) for e in open_ if e[0] not in into]
        if not now:
            key = {c: (len(x), min(x)[0], c) for c, x in into.items()}
            near: dict[str, tuple] = {}
            for p, c in open_:
                for x, y in ((p, c), (c, p)):
                    if y in key and (x not in near or key[y] < near[x]):
                        near[x] = key[y]
            now = [((min(into[c])[1], c), False) for c in key if key[c] < near[c]]
        for e, ok in now:
            out.append((*e, open_.pop(e), ok, k))
    return edges.sparkSession.createDataFrame(out, "parent string, child string, share long, is_inclusion boolean, round int")


#: Category graphs of up to so many edges are marked on the driver; beyond, by joins, with the same result.
MARK_ON_DRIVER = 200_000


def marked(edges: DataFrame) -> DataFrame:
    edges = cut(edges)
    return mark_on_driver(edges) if edges.count() <= MARK_ON_DRIVER else mark_inclusion(edges)


@query("directory_inclusion_marking")
def inclusion(spark: SparkSession, sf: str) -> DataFrame:
    return marked(facet_edges(spark, sf))


@query("directory_mark_keep_all", f"with {FACET} select parent, child, true is_inclusion from fe")
def keep_all(spark: SparkSession, sf: str) -> DataFrame:
    return facet_edges(spark, sf).select("parent", "child", F.lit(True).alias("is_inclusion"))


@query("directory_mark_tree_only", f"with {FACET} select parent, child, parent = min(parent) over (partition by child) and parent < child is_inclusion from fe")
def tree_only(spark: SparkSession, sf: str) -> DataFrame:
    """One parent each, and only towards a later name, so there is no cycle."""
    first = F.min("parent").over(Window.partitionBy("child"))
    return facet_edges(spark, sf).select("parent", "child", ((F.col("parent") == first) & (F.col("parent") < F.col("child"))).alias("is_inclusion"))


@query("directory_mark_by_size", f"with {FACET} select parent, child, p.n > c.n is_inclusion from fe join fn p on p.cat = parent join fn c on c.cat = child")
def by_size(spark: SparkSession, sf: str) -> DataFrame:
    """Only from a larger category to a smaller one."""
    n = facet_members(spark, sf).groupBy("cat").agg(F.count(F.lit(1)).alias("n"))
    e = facet_edges(spark, sf).join(n.select(F.col("cat").alias("parent"), F.col("n").alias("np")), "parent").join(n.select(F.col("cat").alias("child"), F.col("n").alias("nc")), "child")
    return e.select("parent", "child", (F.col("np") > F.col("nc")).alias("is_inclusion"))


def closure(edges: DataFrame, limit: int = 10_000) -> DataFrame:
    """(top, node): everything reachable over edges (parent, child), itself included."""
    nodes = edges.select(F.col("parent").alias("top")).union(edges.select("child")).distinct()
    out = front = cut(nodes.select("top", F.col("top").alias("node")))
    for _ in range(limit):
        step = front.join(edges, F.col("node") == F.col("parent")).select("top", F.col("child").alias("node")).distinct()
        front = cut(step.join(out, ["top", "node"], "left_anti"))
        if front.isEmpty():
            return out
        out = cut(out.unionByName(front))
    raise RuntimeError(f"more than {limit} levels")


@query("directory_closure", f"with recursive {FACET}, ie as (select parent, child from fe join fn p on p.cat = parent join fn c on c.cat = child where p.n > c.n), t(top, node) as (select cat, cat from fn union select top, child from t join ie on parent = node) select top cat, count(distinct id) members, count(distinct node) categories from t join fm on cat = node group by top")
def directory_closure(spark: SparkSession, sf: str) -> DataFrame:
    """Members of each category with those of all categories included in it (edges from larger to smaller)."""
    e = cut(by_size(spark, sf).where("is_inclusion").select("parent", "child"))
    m = facet_members(spark, sf)
    cats = m.select(F.col("cat").alias("top")).distinct().select("top", F.col("top").alias("node"))
    t = closure(e).unionByName(cats).distinct()
    return t.join(m, F.col("node") == F.col("cat")).groupBy(F.col("top").alias("cat")).agg(F.countDistinct("id").alias("members"), F.countDistinct("node").alias("categories"))


@query("directory_ranked_listing", f"with {FACET}, {O.vote('part')} select cat, id, score, row_number() over (partition by cat order by score desc, id) r from fm join s_part using (id) qualify r <= 5")
def ranked_listing(spark: SparkSession, sf: str) -> DataFrame:
    w = Window.partitionBy("cat").orderBy(F.desc("score"), "id")
    return facet_members(spark, sf).join(scores(spark, sf, "part"), "id").withColumn("r", F.row_number().over(w)).where("r <= 5")


@query("directory_classify", kw_sql(", ck as (select lang cat, term, sum(kscore)::bigint w from kw join documents on doc_id = id where doc_id % 2 = 0 group by lang, term), sc as (select id, cat, sum(least(kscore, w))::bigint s from kw join ck using (term) where id % 2 = 1 group by id, cat) select id, arg_max(cat, s * 10 - (case cat when 'de' then 0 when 'en' then 1 when 'es' then 2 else 3 end)) cat from sc group by id"))
def classify(spark: SparkSession, sf: str) -> DataFrame:
    """Documents of odd id to the category (language) whose keywords, learnt from the even ones, they share most."""
    kw = keyword_table(spark, sf)
    even = table(spark, sf, "documents").where("doc_id % 2 = 0").select(F.col("doc_id").alias("id"), F.col("lang").alias("cat"))
    ck = kw.join(even, "id").groupBy("cat", "term").agg(F.sum("kscore").alias("w"))
    s = kw.where("id % 2 = 1").join(ck, "term").groupBy("id", "cat").agg(F.sum(F.least("kscore", "w")).alias("s"))
    return s.groupBy("id").agg(F.min(F.struct((-F.col("s")).alias("s"), "cat")).alias("m")).select("id", "m.cat")


@query("classify_nearest_centroid")
def nearest_centroid(spark: SparkSession, sf: str) -> DataFrame:
    """Vectors of odd id to the label of the nearest mean of the even ones, by cosine."""
    v = table(spark, sf, "embeddings").select("vec_id", "label", "embedding")
    x = v.where("vec_id % 2 = 0").select("label", F.posexplode("embedding").alias("i", "x")).groupBy("label", "i").agg(F.avg("x").alias("x"))
    c = x.groupBy("label").agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "x"))), lambda e: e["x"]).alias("c")).withColumnRenamed("label", "guess")
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, t: s + t)
    sim = dot(F.col("embedding").cast("array<double>"), F.col("c")) / F.sqrt(dot(F.col("c"), F.col("c")))
    s = v.where("vec_id % 2 = 1").crossJoin(F.broadcast(c)).groupBy("vec_id", "label").agg(F.max_by("guess", sim).alias("guess"))
    return s
