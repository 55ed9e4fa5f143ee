"""Assertion workloads over the given tables: (rel, arg1, arg2) strings, built by arithmetic on keys so that SQL can rebuild them.

Each workload has its SQL twin in ``SQL``, over tables registered under their own names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One given table."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def customer_alias(key: Column, index: Column) -> Column:
    """Surface name ``index`` (0 to 2) of a customer."""
    return F.when(index == 0, F.format_string("Customer#%09d", key)).when(index == 1, F.format_string("Cust %d", key)).otherwise(F.format_string("Customer No %d", key))


def bought_relation(index: Column) -> Column:
    """Name ``index`` (0 to 2) of the buying relation."""
    return F.when(index == 0, "bought").when(index == 1, "purchased").otherwise("acquired")


def _facts(spark: SparkSession, sf_dir: str) -> DataFrame:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag")
    return orders.join(items, orders["o_orderkey"] == items["l_orderkey"]).select(F.col("o_custkey").alias("c"), F.col("o_orderkey").alias("o"), F.col("l_partkey").alias("p"), "o_orderpriority", "l_returnflag")


def _twice(facts: DataFrame) -> DataFrame:
    """Each fact, and every fourth once more with both name indices moved on by one."""
    extra = F.when((3 * F.col("o") + F.col("p")) % 4 == 0, F.array(F.lit(0), F.lit(1))).otherwise(F.array(F.lit(0)))
    return facts.withColumn("t", F.explode(extra)).withColumn("at", (F.col("o") + F.col("p") + F.col("t")) % (1 + F.col("c") % 3)).withColumn("rt", (F.col("o") + F.col("p") + F.col("t")) % 3)


def alias_star(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1: purchases under aliases of customers and of the relation."""
    facts = _twice(_facts(spark, sf_dir).select("c", "o", "p").distinct())
    return facts.select(bought_relation(F.col("rt")).alias("rel"), customer_alias(F.col("c"), F.col("at")).alias("arg1"), F.format_string("part %d", F.col("p")).alias("arg2"))


def alias_star_relations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1r: W1 with a buying relation of its own for each order priority and return flag, three names each."""
    facts = _twice(_facts(spark, sf_dir).distinct())
    name = F.concat_ws(" ", bought_relation(F.col("rt")), "o_orderpriority", "l_returnflag")
    return facts.select(name.alias("rel"), customer_alias(F.col("c"), F.col("at")).alias("arg1"), F.format_string("part %d", F.col("p")).alias("arg2"))


def plain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W1b: purchases without aliases."""
    return _facts(spark, sf_dir).select("c", "p").distinct().select(F.lit("bought").alias("rel"), F.format_string("Customer#%09d", F.col("c")).alias("arg1"), F.format_string("part %d", F.col("p")).alias("arg2"))


def geography(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W2: where suppliers and customers (all names) are located, where nations lie, and W1."""
    nation, region = table(spark, sf_dir, "nation"), table(spark, sf_dir, "region")
    supplier = table(spark, sf_dir, "supplier").join(nation, F.col("s_nationkey") == F.col("n_nationkey"))
    customer = table(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    names = F.explode(F.sequence(F.lit(0).cast("long"), F.col("c_custkey") % 3))
    located = supplier.select(F.lit("is located in").alias("rel"), F.col("s_name").alias("arg1"), F.col("n_name").alias("arg2"))
    aliased = customer.withColumn("i", names).select(F.lit("is located in").alias("rel"), customer_alias(F.col("c_custkey"), F.col("i")).alias("arg1"), F.col("n_name").alias("arg2"))
    lies = nation.join(region, F.col("n_regionkey") == F.col("r_regionkey")).select(F.lit("lies in").alias("rel"), F.col("n_name").alias("arg1"), F.col("r_name").alias("arg2"))
    return located.union(aliased).union(lies).union(alias_star(spark, sf_dir))


def tokens(spark: SparkSession, sf_dir: str, lang: str = "en") -> DataFrame:
    """W3: three consecutive tokens of a document as argument, relation, argument."""
    docs = table(spark, sf_dir, "documents").where(F.col("lang") == lang)
    words = docs.select(F.filter(F.split(F.regexp_replace("text", r"[\x20\x09-\x0D]+", " "), " "), lambda x: x != "").alias("w")).where(F.size("w") >= 3)
    triple = F.transform(F.sequence(F.lit(1), F.size("w") - 2), lambda i: F.struct(F.element_at("w", i).alias("arg1"), F.element_at("w", i + 1).alias("rel"), F.element_at("w", i + 2).alias("arg2")))
    return words.select(F.explode(triple).alias("t")).select("t.rel", "t.arg1", "t.arg2")


def document_lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W4: which document contains which line."""
    docs = table(spark, sf_dir, "documents")
    line = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("x")).select("doc_id", F.regexp_replace("x", r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "").alias("x")).where("x <> ''")
    return line.select(F.lit("contains line").alias("rel"), F.format_string("doc %d", F.col("doc_id")).alias("arg1"), F.col("x").alias("arg2"))


def page_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W5: which page links where."""
    pages = table(spark, sf_dir, "pages")
    href = F.explode(F.regexp_extract_all("html", F.lit(r'href="([^"]*)"'), 1))
    return pages.select("url", href.alias("h")).select(F.lit("links to").alias("rel"), F.col("url").alias("arg1"), F.col("h").alias("arg2"))


def host_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W5 by host, where no two hosts are one."""
    return page_links(spark, sf_dir).select("rel", F.regexp_extract("arg1", r"^[a-z]+://([^/?#]*)", 1).alias("arg1"), "arg2").distinct()


def actors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W6: what users (two names each) did to what."""
    events = table(spark, sf_dir, "events")
    return events.select(F.col("event_type").alias("rel"), F.format_string("user %d/%d", F.col("user_id"), F.col("event_id") % 2).alias("arg1"), F.concat(F.lit("k"), F.get_json_object("props", "$.k")).alias("arg2"))


def _sentences(c: Column) -> Column:
    return F.filter(F.transform(F.split(c, r"[.!?\n]"), lambda s: F.regexp_replace(s, r"^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$", "")), lambda s: s != "")


def passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W7: which document or benchmark item contains which sentence."""
    docs = table(spark, sf_dir, "documents").select(F.format_string("doc %d", F.col("doc_id")).alias("arg1"), F.explode(_sentences(F.col("text"))).alias("arg2"))
    items = table(spark, sf_dir, "benchmark").select(F.format_string("item %d", F.col("item_id")).alias("arg1"), F.explode(_sentences(F.col("text"))).alias("arg2"))
    return docs.union(items).select(F.lit("contains passage").alias("rel"), "arg1", "arg2")


def talk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W8: who said what in which conversation."""
    said = table(spark, sf_dir, "conversations").select("role", "conv_id", F.explode(_sentences(F.col("text"))).alias("arg2"))
    return said.select(F.concat(F.col("role"), F.lit(" says")).alias("rel"), F.format_string("conv %d", F.col("conv_id")).alias("arg1"), "arg2")


def flawed_star(spark: SparkSession, sf_dir: str, every: int = 25) -> DataFrame:
    """W1 with known errors: every so often two customers share a name, and a part is always read as two names."""
    number = F.regexp_extract("arg1", r"^Cust ([0-9]+)$", 1).try_cast("long")
    shared = F.when(F.pmod(number, F.lit(every)) == 1, F.format_string("Cust %d", number - 1)).otherwise(F.col("arg1"))
    part = F.regexp_extract("arg2", r"^part ([0-9]+)$", 1).try_cast("long")
    halves = F.when(F.pmod(part, F.lit(every)) == 2, F.array(F.concat("arg2", F.lit(" left")), F.concat("arg2", F.lit(" right")))).otherwise(F.array("arg2"))
    return alias_star(spark, sf_dir).select("rel", shared.alias("arg1"), F.explode(halves).alias("arg2"))


WORKLOADS = {
    "alias_star": alias_star, "alias_relations": alias_star_relations, "plain": plain, "geography": geography, "tokens": tokens, "doc_lines": document_lines, "links": page_links, "host_links": host_links, "actors": actors,
    "passages": passages, "talk": talk,
}


def customer_gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gold clusters of W1 and W2: (kind, name, entity_id) of all customer and relation names."""
    keys = table(spark, sf_dir, "customer").select("c_custkey", F.explode(F.sequence(F.lit(0).cast("long"), F.col("c_custkey") % 3)).alias("i"))
    objects = keys.select(F.lit("object").alias("kind"), customer_alias(F.col("c_custkey"), F.col("i")).alias("name"), F.col("c_custkey").alias("entity_id"))
    relations = spark.range(3).select(F.lit("relation").alias("kind"), bought_relation(F.col("id")).alias("name"), F.lit(0).cast("long").alias("entity_id"))
    return objects.union(relations)


def split_parts(spark: SparkSession, sf_dir: str, every: int = 25) -> DataFrame:
    """(kind, name, entity_id) of the halves in ``flawed_star``: things of their own, with ids below 0."""
    parts = table(spark, sf_dir, "part").where(F.col("p_partkey") % every == 2).select("p_partkey", F.explode(F.array(F.lit("left"), F.lit("right"))).alias("half"))
    return parts.select(F.lit("object").alias("kind"), F.format_string("part %d %s", "p_partkey", "half").alias("name"), (-2 * F.col("p_partkey") - (F.col("half") == "right").cast("long")).cast("long").alias("entity_id"))


def flawed_gold(spark: SparkSession, sf_dir: str, every: int = 25) -> DataFrame:
    """Gold of ``flawed_star``'s customers and halves; a shared name belongs to two entities."""
    gold = customer_gold(spark, sf_dir).where("kind = 'object'")
    shared = F.col("name").rlike(r"^Cust [0-9]+$") & (F.col("entity_id") % every == 1)
    gold = gold.withColumn("name", F.when(shared, F.format_string("Cust %d", F.col("entity_id") - 1)).otherwise(F.col("name")))
    return gold.distinct().unionByName(split_parts(spark, sf_dir, every))


def relation_gold(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gold clusters of W1r's relations: three names for each priority and flag."""
    groups = _facts(spark, sf_dir).select("o_orderpriority", "l_returnflag").distinct()
    named = groups.select(F.concat_ws(" ", "o_orderpriority", "l_returnflag").alias("g")).crossJoin(F.broadcast(spark.range(3)))
    return named.select(F.lit("relation").alias("kind"), F.concat_ws(" ", bought_relation(F.col("id")), "g").alias("name"), F.crc32(F.col("g").cast("binary")).alias("entity_id"))


def token_gold(assertions: DataFrame) -> DataFrame:
    """Gold clusters of W3: tokens that are equal in lower case without attached junk."""
    names = assertions.select(F.explode(F.array("arg1", "arg2")).alias("name")).distinct().withColumn("kind", F.lit("object"))
    names = names.union(assertions.select(F.col("rel").alias("name")).distinct().withColumn("kind", F.lit("relation")))
    bare = F.regexp_replace(F.lower("name"), r"^[^\p{L}\p{N}]+|[^\p{L}\p{N}]+$", "")
    return names.select("kind", "name", F.xxhash64("kind", bare).alias("entity_id"))


_FACTS = "SELECT o_custkey AS c, o_orderkey AS o, l_partkey AS p, o_orderpriority, l_returnflag FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
_TWICE = "SELECT *, (o + p + t) % (1 + c % 3) AS ai, (o + p + t) % 3 AS rt FROM (SELECT *, unnest(CASE WHEN (3 * o + p) % 4 = 0 THEN [0, 1] ELSE [0] END) AS t FROM (SELECT DISTINCT {cols} FROM ({facts})))"
_ALIAS = "CASE {i} WHEN 0 THEN printf('Customer#%09d', {c}) WHEN 1 THEN printf('Cust %d', {c}) ELSE printf('Customer No %d', {c}) END"
_REL = "CASE rt WHEN 0 THEN 'bought' WHEN 1 THEN 'purchased' ELSE 'acquired' END"
_STAR = f"SELECT {_REL} AS rel, {_ALIAS.format(i='ai', c='c')} AS arg1, printf('part %d', p) AS arg2 FROM ({_TWICE.format(cols='c, o, p', facts=_FACTS)})"
_BLANK = r"[\x20\x09-\x0D]+"
_TRIM = rf"^{_BLANK}|{_BLANK}$"
_SENTENCES = r"unnest(list_filter(list_transform(string_split_regex(text, '[.!?\n]'), lambda s: regexp_replace(s, '" + _TRIM + r"', '', 'g')), lambda s: s <> ''))"
SQL = {
    "alias_star": _STAR,
    "alias_relations": f"SELECT {_REL} || ' ' || o_orderpriority || ' ' || l_returnflag AS rel, {_ALIAS.format(i='ai', c='c')} AS arg1, printf('part %d', p) AS arg2 FROM ({_TWICE.format(cols='c, o, p, o_orderpriority, l_returnflag', facts=_FACTS)})",
    "plain": f"SELECT DISTINCT 'bought' AS rel, printf('Customer#%09d', c) AS arg1, printf('part %d', p) AS arg2 FROM ({_FACTS})",
    "geography": f"""SELECT 'is located in' AS rel, s_name AS arg1, n_name AS arg2 FROM supplier JOIN nation ON s_nationkey = n_nationkey
UNION ALL SELECT 'is located in', {_ALIAS.format(i="i", c="c_custkey")}, n_name FROM (SELECT c_custkey, c_nationkey, unnest(range(0, c_custkey % 3 + 1)) AS i FROM customer) JOIN nation ON c_nationkey = n_nationkey
UNION ALL SELECT 'lies in', n_name, r_name FROM nation JOIN region ON n_regionkey = r_regionkey
UNION ALL {_STAR}""",
    "tokens": rf"SELECT w[i + 1] AS rel, w[i] AS arg1, w[i + 2] AS arg2 FROM (SELECT w, unnest(range(1, len(w) - 1)) AS i FROM (SELECT list_filter(string_split(regexp_replace(text, '{_BLANK}', ' ', 'g'), ' '), lambda x: x <> '') AS w FROM documents WHERE lang = 'en'))",
    "doc_lines": rf"SELECT 'contains line' AS rel, printf('doc %d', doc_id) AS arg1, x AS arg2 FROM (SELECT doc_id, regexp_replace(unnest(string_split(text, chr(10))), '{_TRIM}', '', 'g') AS x FROM documents) WHERE x <> ''",
    "links": "SELECT 'links to' AS rel, url AS arg1, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS arg2 FROM pages",
    "host_links": "SELECT DISTINCT 'links to' AS rel, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS arg1, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS arg2 FROM pages",
    "actors": "SELECT event_type AS rel, printf('user %d/%d', user_id, event_id % 2) AS arg1, 'k' || (props::JSON ->> '$.k') AS arg2 FROM events",
    "passages": f"SELECT 'contains passage' AS rel, printf('doc %d', doc_id) AS arg1, {_SENTENCES} AS arg2 FROM documents UNION ALL SELECT 'contains passage', printf('item %d', item_id), {_SENTENCES} FROM benchmark",
    "talk": f"SELECT role || ' says' AS rel, printf('conv %d', conv_id) AS arg1, {_SENTENCES} AS arg2 FROM conversations",
}
SQL_FLAWED = f"""SELECT rel, CASE WHEN regexp_matches(arg1, '^Cust [0-9]+$') AND split_part(arg1, ' ', 2)::BIGINT % 25 = 1 THEN printf('Cust %d', split_part(arg1, ' ', 2)::BIGINT - 1) ELSE arg1 END AS arg1,
unnest(CASE WHEN split_part(arg2, ' ', 2)::BIGINT % 25 = 2 THEN [arg2 || ' left', arg2 || ' right'] ELSE [arg2] END) AS arg2 FROM ({_STAR})"""
