"""Near duplicates by a grouped prefix join on word shingles; exact for its threshold.

Each text is a set of hashed shingles of ``width`` words.  The shingles have one global order: the
*counted* third of the hash space first, by number of documents and then by hash, the rest by hash.
Two sets of similarity ``percent`` share a shingle within the first ``n - ceil(percent * n) + 1`` of
each.  Counted shingles of one document only fill the prefix and need no join, so a text whose prefix
they fill has no partner at all; only the few other texts go on.

Texts with equal sets collapse first, texts with equal prefix and size form a group.  Groups that share
a prefix shingle are compared in two steps that never list all pairs of a family of copies: first each
with the two groups at the ends of its list (a star), expanded to its members; then, after union-find,
only members of different components, and only where size, position and parity bits leave a chance.
Every member pair that remains is verified on the whole sets.

Hashes have 64 bits; two shingles of one pair of texts would have to collide to change a result.

Defined results: null or empty text, or text without words, has an empty set and is linked with
nothing; fewer than ``width`` words are one shingle; rows that share a doc_id are one document that
links where any of its texts does; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut, id_filter, maybe_held, words
from .graph import components

WIDTH, PERCENT = 5, 80
#: One shingle in so many is counted over the corpus; less than the share of a prefix (a fifth) would be too few.
COUNTED = 3
#: Words of 64 parity bits that bound how far two sets are apart.
PARITIES = 16


def shingle_sets(docs: DataFrame, width: int = WIDTH) -> DataFrame:
    """(doc_id, shingles): distinct hashed word shingles of the whole text."""
    text = ascii_lower(F.coalesce(F.col("text").cast("string"), F.lit("")))
    hashed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.transform(words(text), lambda w: F.xxhash64(w)).alias("w"))
    n = F.size("w")
    runs = F.transform(F.sequence(F.lit(0), n - width), lambda i: F.xxhash64(*[F.get(F.col("w"), i + k) for k in range(width)]))
    whole = F.when(n > 0, F.array(F.xxhash64(F.lit("whole"), F.col("w")))).otherwise(F.array().cast("array<bigint>"))
    return hashed.select("doc_id", F.array_distinct(F.when(n >= width, runs).otherwise(whole)).alias("shingles"))


def _prefix_length(n, percent: int):
    return n - F.ceil(n * percent / F.lit(100)).cast("int") + 1


def _described(docs: DataFrame, width: int, percent: int) -> DataFrame:
    """What later steps need of each text: size, two hashes of the set, counted part, spare part."""
    sets = shingle_sets(docs, width)
    n = F.size("shingles")
    counted = F.filter("shingles", lambda x: F.pmod(x, F.lit(COUNTED)) == 0)
    base = sets.select("doc_id", n.alias("n"), F.sort_array("shingles").alias("s"), counted.alias("counted"))
    base = base.select("*", _prefix_length(F.col("n"), percent).alias("p"), F.size("counted").alias("c"))
    spare = F.when(
        (F.col("c") < F.col("p")) & (F.col("n") > 0),
        F.slice(F.filter("s", lambda x: F.pmod(x, F.lit(COUNTED)) != 0), F.lit(1), F.col("p") - F.col("c")),
    ).otherwise(F.array().cast("array<bigint>"))
    return base.select("doc_id", "n", "p", "c", F.xxhash64("s").alias("s1"), F.xxhash64(F.lit(7), "s").alias("s2"), "counted", spare.alias("spare"))


def _verified(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Pairs (a, b) whose whole sets are similar enough."""
    left = sets.select(F.col("doc_id").alias("a"), F.col("shingles").alias("sa"))
    right = sets.select(F.col("doc_id").alias("b"), F.col("shingles").alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    together = F.size("sa") + F.size("sb")
    # 100 * both >= percent * (together - both)
    return pairs.join(left, "a").join(right, "b").where((100 + percent) * both >= percent * together).select("a", "b").distinct()


def _parities(sets: DataFrame, ids: DataFrame) -> DataFrame:
    """(member, b0, b1, ...): bits that tell whether an odd number of a set's shingles falls on them.

    Each bit in which two sets differ needs a shingle that only one of them has, so the number of such
    bits bounds from below how far two sets are apart.
    """
    own = sets.join(ids, "doc_id", "left_semi").select(F.col("doc_id").alias("member"), F.explode("shingles").alias("t"))
    own = own.select("member", F.pmod(F.shiftright("t", 6), F.lit(PARITIES)).alias("w"), F.expr("shiftleft(1L, cast(t & 63 as int))").alias("bit"))
    return own.groupBy("member").agg(*[F.bit_xor(F.when(F.col("w") == k, F.col("bit")).otherwise(F.lit(0).cast("bigint"))).alias(f"b{k}") for k in range(PARITIES)])


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id), one row per row of ``docs``."""
    base = cut(_described(docs, width, percent))

    # equal sets collapse; the least doc_id stands for them
    kinds = base.where("n > 0").groupBy("n", "s1", "s2").agg(F.min("doc_id").alias("rep"))

    # number of documents of each counted shingle, back on the documents where it is at least two
    postings = base.select("doc_id", F.explode("counted").alias("token"))
    shared = postings.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    hits = postings.join(shared, "token").groupBy("doc_id").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("hits"))
    standing = kinds.select(F.col("rep").alias("doc_id")).distinct()
    lean = base.where("n > 0").select("doc_id", "n", "p", "c", "spare").join(standing, "doc_id", "left_semi")
    known = lean.join(hits, "doc_id", "left").select("*", F.coalesce(F.size("hits"), F.lit(0)).alias("h"))
    known = known.where("c - h < p")
    some = F.coalesce(F.transform("hits", lambda x: x["token"]), F.array().cast("array<bigint>"))
    prefix = F.slice(F.concat(some, F.col("spare")), F.lit(1), F.col("p") - F.col("c") + F.col("h"))
    known = known.select("doc_id", "n", "p", prefix.alias("prefix"))

    # groups: equal size and prefix
    key = ["n", F.xxhash64("prefix").alias("k1"), F.xxhash64(F.lit(7), "prefix").alias("k2")]
    keyed = cut(known.select("doc_id", "p", "prefix", *key).distinct())
    heads = keyed.groupBy("n", "k1", "k2").agg(F.min("doc_id").alias("gid"))
    members = cut(keyed.join(heads, ["n", "k1", "k2"]).select("gid", F.col("doc_id").alias("member"), "n", "p", "prefix"))
    groups = members.where("gid = member").select("gid", "n", F.posexplode("prefix").alias("k", "token"), F.col("p"), F.size("prefix").alias("length"))
    groups = cut(groups.select("gid", "n", "k", "token", (F.col("p") - F.col("length")).alias("alone")))
    belong = members.select("gid", "member")

    wanted = belong.select(F.col("member").alias("doc_id")).distinct()
    own = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    own = maybe_held(own, "doc_id", cut(id_filter(wanted, "doc_id")))
    sets = cut(shingle_sets(own, width).join(wanted, "doc_id", "left_semi"))

    # first step: stars around both ends of each list and size class
    rank = F.floor(F.log(F.col("n").cast("double")) / F.log(F.lit(1.25))).cast("int")
    listed = groups.select("gid", "n", "token", rank.alias("rank"))
    hubs = listed.groupBy("token", "rank").agg(F.min("gid").alias("hub"), F.max("gid").alias("far")).where("hub < far")
    star = listed.join(hubs, ["token", "rank"]).select(F.explode(F.array("hub", "far")).alias("hub"), "gid").where("hub <> gid").distinct()
    spread = star.join(belong, "gid").select(F.col("hub").alias("a"), F.col("member").alias("b"))
    inner = belong.where("gid <> member").select(F.col("gid").alias("a"), F.col("member").alias("b"))
    links = cut(_verified(spread.unionByName(inner).distinct(), sets, percent))
    joined = components(links)

    # second step: only what is still apart, by bounds on what a pair can share
    placed = belong.join(joined.select(F.col("node").alias("member"), "component"), "member", "left")
    placed = placed.select("gid", "member", F.coalesce("component", "member").alias("comp"))
    listed = groups.select("gid", "token", "n", (F.col("n") - F.col("alone") - F.col("k")).alias("rest")).join(placed, "gid")
    mixed = listed.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("token")
    listed = cut(listed.join(mixed, "token", "left_semi").select("token", "member", "n", "rest", "comp"))
    marked = cut(listed.join(_parities(sets, listed.select(F.col("member").alias("doc_id")).distinct()), "member"))
    x, y = marked.alias("x"), marked.alias("y")
    both = F.expr("x.n + y.n")
    apart = sum((F.bit_count(F.col(f"x.b{k}").bitwiseXOR(F.col(f"y.b{k}"))) for k in range(1, PARITIES)), F.bit_count(F.col("x.b0").bitwiseXOR(F.col("y.b0"))))
    can = ((100 + percent) * F.least("x.rest", "y.rest") >= percent * both) & ((100 + percent) * (both - apart) >= 2 * percent * both)
    met = x.join(y, (F.col("x.token") == F.col("y.token")) & (F.col("x.comp") < F.col("y.comp")) & can)
    pairs = met.select(F.col("x.member").alias("a"), F.col("y.member").alias("b")).distinct()
    more = _verified(pairs, sets, percent)
    final = components(joined.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))

    classes = kinds.join(final.withColumnRenamed("node", "rep"), "rep", "left").select("n", "s1", "s2", F.coalesce("component", "rep").alias("cid"))
    found = base.select("doc_id", "n", "s1", "s2").join(classes, ["n", "s1", "s2"], "left")
    return found.select("doc_id", F.col("n").cast("long").alias("n_shingles"), F.coalesce("cid", "doc_id").alias("component_id"))


def one_of_each(docs: DataFrame) -> DataFrame:
    """One row of each component of texts: that of the least (doc_id, text hash), null ids last.

    Here every different (doc_id, text) is a member of its own, so only repeated rows and members linked
    by similarity go; a null id is an id like any other, and a text without words goes only as a repeated row.
    """
    key = F.xxhash64(F.col("doc_id").cast("long"), F.col("text").cast("string"))
    members = docs.select(key.alias("doc_id"), "text", F.col("doc_id").cast("long").alias("id"))
    classes = near_duplicates(members.select("doc_id", "text")).select(F.col("doc_id").alias("__key"), "component_id")
    named = members.select(F.col("doc_id").alias("__key"), "id").distinct()
    first = F.min(F.struct(F.col("id").isNull(), "id", "__key")).alias("first")
    stay = classes.distinct().join(named, "__key").groupBy("component_id").agg(first).select(F.col("first.__key").alias("__key"))
    return docs.withColumn("__key", key).join(stay, "__key", "left_semi").dropDuplicates(["__key"]).select(docs.columns)
