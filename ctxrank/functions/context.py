"""Contexts: U = C R^T (M6), R by string similarity (M6a), C from a taxonomy (M6b) or mined (M6f), U from a text that
is being read (M6c), by arithmetic (M6d) and the null context (M6e)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .weights import unit


def compose(relation: DataFrame, links: DataFrame) -> DataFrame:
    """(concept, term, weight), unit per concept: relation (term, concept, weight), links (concept_a, concept_b, weight)."""
    r = relation.select("term", F.col("concept").alias("concept_b"), F.col("weight").alias("r"))
    joined = r.join(F.broadcast(links.withColumnRenamed("weight", "c")), "concept_b")
    return unit(joined.groupBy(F.col("concept_a").alias("concept"), "term").agg(F.sum(F.col("r") * F.col("c")).alias("weight")), ["concept"])


def relate(vocab: DataFrame, concepts: DataFrame, max_dist: int = 2) -> DataFrame:
    """Relation of terms and concept labels by edit distance: weight 1 - distance / longer length.

    Labels are a bounded list; terms are kept apart from labels that differ too much in length before distances are taken.
    """
    c = F.broadcast(concepts.select("concept", "label"))
    near = F.abs(F.length("term") - F.length("label")) <= max_dist
    d = F.levenshtein("term", "label")
    return vocab.select("term").join(c, near & (d <= max_dist)).select("term", "concept", (F.lit(1.0) - d / F.greatest(F.length("term"), F.length("label"))).alias("weight")).where("weight > 0")


def taxonomy(edges: DataFrame, decay: float = 0.5) -> DataFrame:
    """links: decay^(path length) for every two nodes of a tree of (parent, child), through their nearest common ancestor."""
    spark = edges.sparkSession
    view = f"edges_{id(edges)}"
    edges.createOrReplaceTempView(view)
    up = spark.sql(f"""
        WITH RECURSIVE up(node, ancestor, steps) AS (
            SELECT n, n, 0 FROM (SELECT parent AS n FROM {view} UNION SELECT child FROM {view})
            UNION ALL SELECT up.node, e.parent, up.steps + 1 FROM up JOIN {view} e ON e.child = up.ancestor)
        SELECT * FROM up""")
    a, b = up.select(F.col("node").alias("concept_a"), "ancestor", F.col("steps").alias("x")), up.select(F.col("node").alias("concept_b"), "ancestor", F.col("steps").alias("y"))
    return a.join(b, "ancestor").groupBy("concept_a", "concept_b").agg(F.min(F.col("x") + F.col("y")).alias("steps")).select("concept_a", "concept_b", F.pow(F.lit(decay), F.col("steps")).alias("weight"))


def mine_links(postings: DataFrame, concept_terms: list[str]) -> DataFrame:
    """links between concept terms: cosine of their columns over the documents."""
    d = postings.where(F.col("term").isin(concept_terms))
    a, b = d.select("doc_id", F.col("term").alias("concept_a"), F.col("weight").alias("x")), d.select("doc_id", F.col("term").alias("concept_b"), F.col("weight").alias("y"))
    norm = d.groupBy("term").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("n"))
    dots = a.join(b, "doc_id").groupBy("concept_a", "concept_b").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    na, nb = norm.select(F.col("term").alias("concept_a"), F.col("n").alias("na")), norm.select(F.col("term").alias("concept_b"), F.col("n").alias("nb"))
    return dots.join(F.broadcast(na), "concept_a").join(F.broadcast(nb), "concept_b").select("concept_a", "concept_b", (F.col("dot") / (F.col("na") * F.col("nb"))).alias("weight"))


def sentences(texts: DataFrame, id_col: str, text_col: str = "text") -> DataFrame:
    """(id, sentence, term): distinct terms of the sentences of each text, cut at full stops."""
    cut = texts.select(F.col(id_col).alias("id"), F.posexplode(F.split(F.lower(text_col), r"\.")).alias("sentence", "s"))
    return cut.select("id", "sentence", F.explode(F.split("s", r"[^\p{L}]+")).alias("term")).where("term <> ''").distinct()


def from_texts(texts: DataFrame, vocab: DataFrame, documents: int, n_concepts: int, id_col: str = "item_id") -> DataFrame:
    """(ctx_id, concept, term, weight): each text's strongest keywords as concepts; a term's weight is the number of
    sentences that it shares with the concept. Texts with fewer keywords give fewer concepts."""
    from pyspark.sql import Window

    from .text import tokens

    tf = tokens(texts, id_col).groupBy(F.col("doc_id").alias("id"), "term").agg(F.count(F.lit(1)).alias("tf"))
    idf = F.log(F.lit(1.0) + F.lit(float(documents)) / F.coalesce("df", F.lit(1)))
    ranked = tf.join(vocab, "term", "left").withColumn("score", F.round(F.col("tf") * idf, 9))
    w = Window.partitionBy("id").orderBy(F.desc("score"), "term")
    concepts = ranked.withColumn("concept", F.row_number().over(w) - 1).where(F.col("concept") < n_concepts).select("id", "concept", F.col("term").alias("label"))
    s = sentences(texts, id_col)
    holds = s.join(concepts, (s["id"] == concepts["id"]) & (s["term"] == concepts["label"])).select(s["id"].alias("id"), "sentence", "concept")
    shared = holds.join(s, ["id", "sentence"]).groupBy(F.col("id").cast("int").alias("ctx_id"), "concept", "term").agg(F.count(F.lit(1)).cast("double").alias("weight"))
    return unit(shared, ["ctx_id", "concept"])


def ranked_vocabulary(vocab: DataFrame, c: int) -> tuple[DataFrame, int]:
    """The (r, term) of the most frequent terms that arithmetic contexts and queries draw from, and their number."""
    top = vocab.orderBy(F.desc("df"), "term").limit(max(4 * c, 60)).collect()
    rows = [(i, r.term) for i, r in enumerate(top)]
    return vocab.sparkSession.createDataFrame(rows, "r int, term string"), len(rows)


def synthetic(vocab: DataFrame, c: int) -> DataFrame:
    """Three to five keywords per concept, drawn by integer arithmetic so that SQL can repeat it."""
    spark = vocab.sparkSession
    ranks, size = ranked_vocabulary(vocab, c)
    slots = [(h, (7 * h + 13 * i + 5) % size, 1.0 / (1 + i)) for h in range(c) for i in range(3 + h % 3)] if size else []
    drawn = spark.createDataFrame(slots, "concept int, r int, weight double").join(ranks, "r")
    summed = drawn.groupBy("concept", "term").agg(F.sum("weight").alias("weight"))
    return unit(summed, ["concept"]).select(F.lit(0).alias("ctx_id"), "concept", "term", "weight")


def queries(vocab: DataFrame, c: int, n: int = 30, words: int = 3, odd_weight: float = 1.0) -> DataFrame:
    """``n`` queries of ``words`` keywords; every second keyword may weigh less."""
    spark = vocab.sparkSession
    ranks, size = ranked_vocabulary(vocab, c)
    slots = [(q, (11 * q + 17 * i) % size, odd_weight if i % 2 else 1.0) for q in range(n) for i in range(words)] if size else []
    drawn = spark.createDataFrame(slots, "qid int, r int, weight double").join(ranks, "r")
    return unit(drawn.groupBy("qid", "term").agg(F.sum("weight").alias("weight")), ["qid"]).select("qid", "term", "weight")


def identity(terms: DataFrame) -> DataFrame:
    """The null context of a small vocabulary: every term is its own concept."""
    rows = [(0, i, r.term, 1.0) for i, r in enumerate(terms.select("term").distinct().orderBy("term").collect())]
    return terms.sparkSession.createDataFrame(rows, "ctx_id int, concept int, term string, weight double")
