"""Ontologies built from tables: word lexicons, a warehouse, the web, events."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from focusmatch.functions.similarity import fold
from focusmatch.model import Ontology
from focusmatch.runtime import materialise

#: Shortest word that is a concept.
SHORTEST = 3


def word_arrays(df: DataFrame, text: Column, lang: Column, doc: Column) -> DataFrame:
    """``doc, lang, words``: the words of every whole text in order, as one array; a null language is ``und``."""
    found = F.filter(F.regexp_extract_all(fold(F.coalesce(text, F.lit(""))), F.lit("[a-z]+"), F.lit(0)), lambda w: F.length(w) >= SHORTEST)
    return df.select(doc.alias("doc"), F.coalesce(lang, F.lit("und")).alias("lang"), found.alias("words"))


def words_of(df: DataFrame, text: Column, lang: Column, doc: Column) -> DataFrame:
    """``doc, lang, at, word``: a row for every word of every text."""
    return word_arrays(df, text, lang, doc).select("doc", "lang", F.posexplode("words").alias("at", "word"))


def counted_words(df: DataFrame, text: Column, lang: Column, doc: Column, min_count: int, min_docs: int) -> DataFrame:
    """``lang, term, n``: words with their occurrences and pairs of neighbouring words ("word next") with their texts.

    Both come from one pass over the texts and one count: pairs are taken inside a row's own
    array, each once a text, so no text is shuffled to order its words.  What stays below
    ``min_count`` and ``min_docs`` is left out.
    """
    following = F.slice("words", F.lit(2), F.greatest(F.size("words"), F.lit(1)))
    pairs = F.filter(F.array_distinct(F.zip_with("words", following, lambda a, b: F.when(a != b, F.concat(a, F.lit(" "), b)))), lambda p: p.isNotNull())
    terms = word_arrays(df, text, lang, doc).select("lang", F.explode(F.concat("words", pairs)).alias("term"))
    least = F.when(F.col("term").contains(" "), F.lit(min_docs)).otherwise(F.lit(min_count))
    return terms.groupBy("lang", "term").agg(F.count("*").alias("n")).where(F.col("n") >= least)


def lexicon_concepts(counted: DataFrame, name: str) -> DataFrame:
    """A concept for every counted word of a language."""
    rows = counted.where(~F.col("term").contains(" "))
    return rows.select(F.concat_ws(":", "lang", "term").alias("concept_id"), F.lit(name).alias("ontology"), F.col("term").alias("label"), "lang", F.lit("word").alias("kind"), "n")


def narrows(concepts: DataFrame) -> DataFrame:
    """Each word below its longest proper prefix that is a concept of its language."""
    rows = concepts.select("lang", F.col("label").alias("word")).where(F.length("word") > SHORTEST)
    cut = rows.select("lang", "word", F.explode(F.sequence(F.lit(SHORTEST), F.length("word") - 1)).alias("k"))
    cut = cut.select("lang", "word", "k", F.expr("substring(word, 1, k)").alias("label"))
    found = cut.join(concepts.select("lang", "label"), ["lang", "label"]).groupBy("lang", "word").agg(F.max_by("label", "k").alias("up"))
    return found.select(
        F.concat_ws(":", "lang", "word").alias("src"), F.concat_ws(":", "lang", "up").alias("dst"), F.lit("narrows").alias("rel"), F.lit("taxonomic").alias("family"), F.lit(1.0).alias("weight")
    )


def precedes(counted: DataFrame, concepts: DataFrame) -> DataFrame:
    """Each word to the next of the same text, for every counted pair of concepts."""
    often = counted.where(F.col("term").contains(" "))
    ends = F.split("term", " ")
    rows = often.select(F.concat_ws(":", "lang", F.get(ends, 0)).alias("src"), F.concat_ws(":", "lang", F.get(ends, 1)).alias("dst"))
    known = concepts.select("concept_id")
    rows = rows.join(known.withColumnRenamed("concept_id", "src"), "src", "left_semi").join(known.withColumnRenamed("concept_id", "dst"), "dst", "left_semi")
    return rows.select("src", "dst", F.lit("precedes").alias("rel"), F.lit("associative").alias("family"), F.lit(1.0).alias("weight"))


def lexicon_ontology(df: DataFrame, text: Column, lang: Column, doc: Column, name: str, min_count: int = 2, min_docs: int = 3) -> Ontology:
    """Words of a text table: ``narrows`` along prefixes and ``precedes`` along texts."""
    counted = materialise(counted_words(df, text, lang, doc, min_count, min_docs), "counted")
    concepts = lexicon_concepts(counted, name)
    relations = materialise(narrows(concepts).unionByName(precedes(counted, concepts)), "relations")
    return Ontology.of(concepts, relations, name)


def documents_lexicon(documents: DataFrame, min_count: int = 2, min_docs: int = 3) -> Ontology:
    return lexicon_ontology(documents, F.col("text"), F.col("lang"), F.col("doc_id"), "documents", min_count, min_docs)


def page_text(html: Column) -> Column:
    """Text of a page without scripts, styles, tags and entities."""
    bare = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?s)<script.*?</script>|<style.*?</style>|<!--.*?-->", " ")
    return F.regexp_replace(F.regexp_replace(bare, r"<[^>]*>", " "), r"&[a-zA-Z]+;", " ")


def page_lang(html: Column) -> Column:
    found = F.regexp_extract(F.coalesce(html, F.lit("")), r'<html lang="([a-z]+)"', 1)
    return F.when(found != "", found)


def pages_lexicon(pages: DataFrame, min_count: int = 2, min_docs: int = 2) -> Ontology:
    return lexicon_ontology(pages, page_text(F.col("html")), page_lang(F.col("html")), F.col("page_id"), "pages", min_count, min_docs)


def talk_table(conversations: DataFrame, benchmark: DataFrame, lexicon: DataFrame) -> DataFrame:
    """``doc, text, lang`` of conversation turns and benchmark items, in the language whose lexicon has most of their words.

    Ties go by alphabet; a text without a known word is ``und``.
    """
    turns = conversations.select(F.concat_ws(":", F.lit("c"), F.col("conv_id").cast("string"), F.col("turn").cast("string"), "role").alias("doc"), "text")
    texts = turns.unionByName(benchmark.select(F.concat_ws(":", F.lit("b"), F.col("item_id").cast("string")).alias("doc"), "text"))
    texts = texts.groupBy("doc").agg(F.min("text").alias("text"))  # a repeated turn is one text
    hits = words_of(texts, F.col("text"), F.lit(None).cast("string"), F.col("doc")).select("doc", "word")
    hits = hits.join(lexicon.select(F.col("label").alias("word"), F.col("lang").alias("of")), "word").groupBy("doc", "of").agg(F.count("*").alias("n"))
    best = hits.groupBy("doc").agg(F.min(F.struct((-F.col("n")).alias("n"), F.col("of").alias("of"))).alias("best"))
    return texts.join(best, "doc", "left").select("doc", "text", F.coalesce("best.of", F.lit("und")).alias("lang"))


def talk_lexicon(conversations: DataFrame, benchmark: DataFrame, documents: Ontology, min_count: int = 1, min_docs: int = 2) -> Ontology:
    texts = materialise(talk_table(conversations, benchmark, documents.concepts), "talk")
    return lexicon_ontology(texts, F.col("text"), F.col("lang"), F.col("doc"), "talk", min_count, min_docs)


def warehouse_ontology(tables: dict[str, DataFrame]) -> Ontology:
    """Places, parties and parts of the star schema."""
    t = tables

    def concept(df: DataFrame, prefix: str, key: str, label: str, kind: str) -> DataFrame:
        return df.select(F.concat_ws(":", F.lit(prefix), F.col(key).cast("string")).alias("concept_id"), F.col(label).cast("string").alias("label"), F.lit(kind).alias("kind")).where(F.col(key).isNotNull()).distinct()

    def edge(df: DataFrame, a: tuple[str, str], b: tuple[str, str], rel: str, family: str) -> DataFrame:
        ends = [F.concat_ws(":", F.lit(p), F.col(c).cast("string")).alias(n) for (p, c), n in ((a, "src"), (b, "dst"))]
        return df.where(F.col(a[1]).isNotNull() & F.col(b[1]).isNotNull()).select(*ends, F.lit(rel).alias("rel"), F.lit(family).alias("family")).distinct()

    part = t["part"].withColumn("noun", F.substring_index("p_name", " ", -1))
    concepts = [
        concept(t["region"], "region", "r_regionkey", "r_name", "region"), concept(t["nation"], "nation", "n_nationkey", "n_name", "nation"),
        concept(t["supplier"], "supplier", "s_suppkey", "s_name", "supplier"), concept(t["customer"], "customer", "c_custkey", "c_name", "customer"),
        concept(part, "part", "p_partkey", "p_name", "part"), concept(part, "name", "p_name", "p_name", "name"), concept(part, "noun", "noun", "noun", "noun"),
        concept(part, "brand", "p_brand", "p_brand", "brand"), concept(part, "type", "p_type", "p_type", "type"), concept(t["customer"], "segment", "c_mktsegment", "c_mktsegment", "segment"),
    ]
    relations = [
        edge(t["nation"], ("nation", "n_nationkey"), ("region", "n_regionkey"), "located_in", "taxonomic"),
        edge(t["supplier"], ("supplier", "s_suppkey"), ("nation", "s_nationkey"), "located_in", "taxonomic"),
        edge(t["customer"], ("customer", "c_custkey"), ("nation", "c_nationkey"), "located_in", "taxonomic"),
        edge(part, ("part", "p_partkey"), ("name", "p_name"), "narrows", "taxonomic"), edge(part, ("name", "p_name"), ("noun", "noun"), "narrows", "taxonomic"),
        edge(part, ("part", "p_partkey"), ("brand", "p_brand"), "has_brand", "associative"), edge(part, ("part", "p_partkey"), ("type", "p_type"), "has_type", "associative"),
        edge(t["customer"], ("customer", "c_custkey"), ("segment", "c_mktsegment"), "in_segment", "associative"),
        edge(t["lineitem"], ("supplier", "l_suppkey"), ("part", "l_partkey"), "supplies", "associative"),
    ]
    return Ontology.of(reduce(DataFrame.unionByName, concepts), reduce(DataFrame.unionByName, relations), "warehouse")


def host_of(url: Column) -> Column:
    return F.lower(F.regexp_extract(url, r"^[A-Za-z]+://([^/?#:]+)", 1))


def web_ontology(pages: DataFrame) -> Ontology:
    """Hosts below their domains, and links between hosts; relative links stay on the host and add nothing."""
    rows = pages.select(host_of(F.col("url")).alias("host"), F.explode(F.regexp_extract_all(F.coalesce("html", F.lit("")), F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    links = rows.select("host", host_of(F.col("href")).alias("to")).where("host <> '' and to <> '' and host <> to").distinct()
    hosts = pages.select(host_of(F.col("url")).alias("host")).unionByName(links.select(F.col("to").alias("host"))).where("host <> ''").distinct()
    domain = F.substring_index("host", ".", -2)
    concepts = hosts.select(F.concat(F.lit("host:"), "host").alias("concept_id"), F.col("host").alias("label"), F.lit("host").alias("kind")).unionByName(
        hosts.select(F.concat(F.lit("domain:"), domain).alias("concept_id"), domain.alias("label"), F.lit("domain").alias("kind")).distinct()
    )
    relations = hosts.select(F.concat(F.lit("host:"), "host").alias("src"), F.concat(F.lit("domain:"), domain).alias("dst"), F.lit("narrows").alias("rel"), F.lit("taxonomic").alias("family")).unionByName(
        links.select(F.concat(F.lit("host:"), "host").alias("src"), F.concat(F.lit("host:"), "to").alias("dst"), F.lit("links_to").alias("rel"), F.lit("associative").alias("family"))
    )
    return Ontology.of(concepts, relations, "web")


def event_steps(events: DataFrame) -> DataFrame:
    """``src, dst, n``: how often a user's event of one type is followed by one of another."""
    from pyspark.sql import Window

    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    rows = events.select("user_id", "ts", "event_id", "event_type").withColumn("before", F.lag("event_type").over(order))
    return rows.where("before is not null and before <> event_type").groupBy(F.col("before").alias("src"), F.col("event_type").alias("dst")).agg(F.count("*").alias("n"))


def event_ontology(events: DataFrame) -> Ontology:
    kinds = events.where("event_type is not null").groupBy("event_type").agg(F.count("*").alias("n"))
    concepts = kinds.select(F.concat(F.lit("event:"), "event_type").alias("concept_id"), F.col("event_type").alias("label"), F.lit("event").alias("kind"), "n")
    steps = event_steps(events).select(F.concat(F.lit("event:"), "src").alias("src"), F.concat(F.lit("event:"), "dst").alias("dst"), F.lit("precedes").alias("rel"), F.lit("associative").alias("family"), F.col("n").cast("double").alias("weight"))
    return Ontology.of(concepts, steps, "events")


def union_ontology(name: str, *parts: Ontology) -> Ontology:
    """All concepts and relations; a concept that several have keeps the least of its rows and the sum of its counts."""
    rows = reduce(DataFrame.unionByName, [p.concepts for p in parts])
    one = rows.groupBy("concept_id").agg(F.lit(name).alias("ontology"), F.min("label").alias("label"), F.min("lang").alias("lang"), F.min("kind").alias("kind"), F.sum("n").alias("n"))
    return Ontology.of(one, reduce(DataFrame.unionByName, [p.relations for p in parts]).distinct(), name)


def perturbed(concept_id: Column, label: Column, level: int = 1) -> Column:
    """A label misspelt by the md5 of its id: level 1 drops the middle letter of a quarter of them, level 2 of all and doubles the first, 0 leaves them.

    Level 3, which takes other concepts' labels, is :func:`exchanged`.
    """
    half = F.floor(F.length(label) / 2).cast("int")
    dropped = F.concat(F.substr(label, F.lit(1), half), F.substr(label, half + 2, F.length(label)))
    if level == 0:
        return label
    if level == 1:
        return F.when(F.substring(F.md5(concept_id), 3, 1).isin("0", "1", "2", "3"), dropped).otherwise(label)
    return F.concat(F.substring(dropped, 1, 1), dropped)


def exchanged(concepts: DataFrame, keys: tuple[str, ...] = ("task",), share: int = 4) -> DataFrame:
    """Labels of a part of the concepts (``small_id, label``), one in sixteenths ``share``, exchanged for each other's.

    Among those the md5 of the id picks, each takes the label of the next by that md5, the last the
    first's: spelling is of no use for them, and only the structure around them can tell what they are.
    """
    from pyspark.sql import Window

    key = F.md5(F.col("small_id"))
    rows = concepts.withColumn("_picked", F.conv(F.substring(key, 4, 1), 16, 10).cast("int") < share)
    order = Window.partitionBy(*keys, "_picked").orderBy(key)  # the concepts of a small ontology
    first = F.first("label").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing))
    other = F.coalesce(F.lead("label").over(order), first)
    return rows.withColumn("label", F.when(F.col("_picked"), other).otherwise(F.col("label"))).select(*concepts.columns)
