"""Dirty relations made from the given tables by digests, so that the same rows come out of any engine.

`draw` is the integer of the first four hex digits of md5(key|copy|tag).  `eid` is the hidden entity; rules never see it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .tables import load

# Syllables of the invented names, one for each hex digit.
SYLLABLES = ["ka", "lo", "mi", "ne", "ru", "sa", "to", "vi", "be", "du", "fa", "go", "hi", "jo", "pe", "zu"]


def digest(*parts: Column) -> Column:
    return F.md5(F.concat_ws("|", *(p.cast("string") for p in parts)).cast("binary"))


def draw(key: Column, copy: Column, tag: str) -> Column:
    return F.conv(F.substring(digest(key, copy, F.lit(tag)), 1, 4), 16, 10).cast("int")


def _cut(text: Column, at: Column) -> Column:
    """`text` without the character at a place from 0."""
    return F.concat(F.substring(text, F.lit(1), at), F.substring(text, at + 2, F.length(text)))


def _put(text: Column, at: Column, char: str) -> Column:
    return F.concat(F.substring(text, F.lit(1), at), F.lit(char), F.substring(text, at + 2, F.length(text)))


def _copies(df: DataFrame, key: str, n: int, percent: int) -> DataFrame:
    """Copy 0 of each row, and each further copy with a chance."""
    rows = df.withColumn("copy", F.explode(F.array(*map(F.lit, range(n + 1)))))
    return rows.where((F.col("copy") == 0) | (draw(F.col(key), F.col("copy"), "keep") % 100 < percent))


def dirty_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rid, eid, title, model, brand, size): parts with up to two copies whose attributes err independently."""
    part = load(spark, sf_dir, "part").select(F.col("p_partkey").alias("k"), "p_name", "p_type", "p_brand", "p_size")
    key, copy = F.col("k"), F.col("copy")
    clean = _copies(part, "k", 2, 50)
    title = F.concat_ws(" ", "p_name", F.lower("p_type"), F.substring(F.md5(key.cast("string").cast("binary")), 1, 3))
    clean = clean.withColumn("t", title).withColumn("m", F.substring(F.md5(F.concat(F.lit("m"), key.cast("string")).cast("binary")), 1, 8))
    dirty, how, where = copy > 0, draw(key, copy, "t") % 100, draw(key, copy, "tp")
    first = F.instr("t", " ")
    moved = F.concat(F.substring(F.col("t"), first + 1, F.length("t")), F.lit(" "), F.substring(F.col("t"), F.lit(1), first - 1))
    title = F.when(dirty & (how < 20), moved).when(dirty & (how < 35), F.substring(F.col("t"), F.lit(1), F.length("t") - 4)).when(dirty & (how < 70), _cut(F.col("t"), where % F.length("t"))).otherwise(F.col("t"))
    how, where = draw(key, copy, "m") % 100, draw(key, copy, "mp") % 8
    model = F.when(dirty & (how < 30), _cut(F.col("m"), where)).when(dirty & (how < 60), _put(F.col("m"), where, "z")).otherwise(F.col("m"))
    brand = F.when(dirty & (draw(key, copy, "b") % 100 < 15), None).otherwise(F.col("p_brand"))
    size = F.when(dirty & (draw(key, copy, "s") % 100 < 15), F.col("p_size") % 50 + 1).otherwise(F.col("p_size"))
    return clean.select((key * 10 + copy).cast("long").alias("rid"), key.cast("long").alias("eid"), title.alias("title"), model.alias("model"), brand.alias("brand"), size.cast("int").alias("size"))


def dirty_people(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rid, eid, name, tel, email, addr, gender): customers with one copy of about a third, whose errors come together.

    Three customers with neighbouring keys are a household: one surname and one street, and often one region, so that members
    are hard to tell from copies.
    """
    customer = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k"), "c_nationkey")
    nation = load(spark, sf_dir, "nation").select("n_nationkey", "n_name", "n_regionkey")
    region = load(spark, sf_dir, "region").select("r_regionkey", "r_name")
    rows = customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    rows, key, copy = _copies(rows, "k", 1, 30), F.col("k"), F.col("copy")
    home = F.floor(key / 3)
    code = lambda tag, of=key: F.md5(F.concat(F.lit(tag), of.cast("string")).cast("binary"))
    syllable = lambda i, c: F.element_at(F.array(*map(F.lit, SYLLABLES)), F.conv(F.substring(c, i, 1), 16, 10).cast("int") + 1)
    word = lambda i, c: F.concat(*(syllable(j, c) for j in range(i, i + 3)))
    rows = rows.withColumn("w1", word(1, code("n"))).withColumn("w2", word(1, code("h", home))).withColumn("w3", word(4, code("h", home))).withColumn("profile", F.when(copy > 0, draw(key, copy, "profile") % 100).otherwise(F.lit(0)))
    rows = rows.withColumn("n0", F.concat_ws(" ", "w1", "w2")).withColumn("t0", F.substring(code("t"), 1, 8)).withColumn("e0", F.concat(F.col("w1"), F.lit("@"), F.substring(code("e"), 1, 4)))
    rows = rows.withColumn("a0", F.lower(F.concat_ws(" ", "w3", F.lit("street"), (home % 97).cast("string"), "r_name")))
    part, gone, light = (F.col("profile") >= 25) & (F.col("profile") < 50), (F.col("profile") >= 50) & (F.col("profile") < 75), F.col("profile") >= 75
    at = lambda tag, text: draw(key, copy, tag) % F.length(text)
    turned = F.concat_ws(" ", "w2", "w1")
    name = F.when(part, F.concat_ws(" ", F.substring("w1", 1, 2), "w2")).when(light, _put(turned, at("np", "n0"), "x")).otherwise(F.col("n0"))
    addr = F.when(part, F.concat_ws(" ", "w3", F.lit("st"), (home % 97).cast("string"))).when(light, _put(F.col("a0"), at("ap", "a0"), "x")).otherwise(F.col("a0"))
    tel = F.when(gone, None).when(light, _cut(F.col("t0"), at("tp", "t0"))).otherwise(F.col("t0"))
    email = F.when(gone, None).when(light, _cut(F.col("e0"), at("ep", "e0"))).otherwise(F.col("e0"))
    gender = F.when(key % 2 == 0, F.lit("f")).otherwise(F.lit("m"))
    return rows.select((key * 10 + copy).cast("long").alias("rid"), key.cast("long").alias("eid"), name.alias("name"), tel.alias("tel"), email.alias("email"), addr.alias("addr"), gender.alias("gender"))


def docs_keys(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(rid, head, tail, n_chars, lang): the ends of document texts, printable ASCII only, so that all engines count characters alike."""
    plain = F.regexp_replace("text", "[^ -~]", "")
    docs = load(spark, sf_dir, "documents").select(F.col("doc_id").alias("rid"), plain.alias("t"), F.col("n_chars").cast("long").alias("n_chars"), "lang")
    return docs.select("rid", F.substring("t", 1, 40).alias("head"), F.expr("right(t, 40)").alias("tail"), "n_chars", "lang")
