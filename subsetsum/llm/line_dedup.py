"""Line deduplication, exact and fuzzy, with DataFrame functions only.

A line (between newlines, trimmed of spaces) is the set of its runs of :data:`SHINGLE` characters, one at
every place.  Equal lines collapse first, whatever their length.  The signature of a line holds the least
hash of each of :data:`BINS` bins of its shingles' hashes; two neighbouring bins make a band.  Lines that
share a band are candidates; a pair counts when the Jaccard similarity of the whole sets is at least
``percent``.  Union-find joins the pairs, and of each component the line of the least (doc_id, text hash,
position) stays.

In a band's list every line meets the least line of the list.  Lines of a list that are then still in
different components meet pair by pair in a short list; in a long one through a prefix join over their whole
sets, rarest shingles first: first with the ends of each shingle's list, then all that are still apart and
that size and position leave a chance.  Parity bits of the whole sets keep pairs that cannot be similar from
leaving these joins.  Hot keys are salted.  No list is gathered and no family of copies is spread into all its pairs.

Shingles are hashed in generated code, a row for each, and fold into their line's bins before anything is
shuffled; a line's position in the text is cut to runs of :data:`RUN` characters, so no array grows with it.

Recall: two sets of similarity s agree in a bin with chance s, so of the pairs at 0.8 a share of
1 - (1 - 0.64)^5 = 0.994 has a common band, and of these 0.99 agree in :data:`AGREE` bins at least (at 0.85,
0.998 and 0.998); a pair that does both is found however long the band's list is.  Lines are named by a 64-bit hash in the fuzzy part and by 128 bits where equal lines are counted.

Defined results: null or empty text has no lines; lines without a character other than spaces always stay;
lines shorter than a shingle go only as exact repeats; a text keeps the order of its other lines; rows that
share doc_id and text are one document (all keep the same lines); an empty table gives no rows; other
columns pass through, and clashing names are not disturbed.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, id_filter, maybe_held, spread_join
from .graph import components

SHINGLE, BINS, PERCENT = 10, 10, 80
#: Bins in which the signatures of two candidates have to agree before their sets are compared.
AGREE = 6
#: Lines of a band's list that are compared pair by pair; those of longer lists meet by their shingles.
SHORT = 500
#: Words of 64 parity bits that bound how far two sets are apart.
PARITIES = 16
#: A bin is left empty with a chance of exp(-NEAR) only.
NEAR = 8
#: Characters of a line that are cut into shingles at once.
RUN = 4096
_WIDE, _UNIT = 4, 2  # bytes of a character in UTF-32, of a unit in UTF-16


def _lines(docs: DataFrame) -> DataFrame:
    """(doc_id, th, pos, line) of the lines that can be removed."""
    text = F.col("text").cast("string")
    split_up = docs.where(text.isNotNull()).select(
        F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("th"), F.split(text, "\n").alias("lines")
    )
    # no text is without a line; the outer form keeps the optimizer from splitting once more to see that
    cut_up = split_up.select("doc_id", "th", F.posexplode_outer("lines").alias("pos", "line"))
    return cut_up.select("doc_id", "th", "pos", F.trim("line").alias("line")).where("line <> ''")


def _set(line: Column) -> Column:
    """The hashes of a line's shingles, each once; a shorter line has none.

    A shingle is hashed in UTF-16 in every line.  Where each character is one unit it is cut out of the line's
    own bytes, which takes half the time of UTF-32; else its place is found in UTF-32.
    """

    def runs(b: Column, width: int) -> tuple[Column, Callable[[Column], Column]]:
        starts = F.sequence(F.lit(1), F.octet_length(b) - width * SHINGLE + 1, F.lit(width))
        return starts, lambda at: F.substring(b, at, F.lit(width * SHINGLE))

    def narrow(b: Column) -> Column:
        starts, run = runs(b, _UNIT)
        return F.transform(starts, lambda at: F.xxhash64(run(at)))

    def wide(b: Column) -> Column:
        starts, run = runs(b, _WIDE)
        return F.transform(starts, lambda at: F.xxhash64(F.encode(F.decode(run(at), "UTF-32"), "UTF-16BE")))

    # as a variable of the outer function the bytes are made once, not for each place
    once = lambda made, of: F.get(F.transform(F.array(made), of), F.lit(0))
    made = once(F.encode(line, "UTF-16BE"), lambda b: F.when(F.octet_length(b) == _UNIT * F.length(line), narrow(b)).otherwise(once(F.encode(line, "UTF-32"), wide)))
    return F.array_distinct(F.when(F.length(line) >= SHINGLE, made).otherwise(F.array().cast("array<bigint>")))


def signatures(docs: DataFrame) -> DataFrame:
    """(h1, least): every distinct line of at least a shingle, and the least hash of each bin (null where it is empty)."""
    # places are those of UTF-16 units, half as wide as characters of UTF-32: this only makes candidates
    long = _lines(docs).where(F.length("line") >= SHINGLE).select(F.xxhash64("line").alias("h1"), F.encode("line", "UTF-16BE").alias("b"))
    starts = F.sequence(F.lit(1), F.octet_length("b") - _UNIT * SHINGLE + 1, F.lit(_UNIT * RUN))
    # a bin's least hash lies below NEAR times its mean place but for a chance of exp(-NEAR); the rest need not be kept
    share = F.lit(float(NEAR * BINS * _UNIT)) / F.octet_length("b")
    top = F.when(share < 1, (F.lit(-(2.0**63)) + share * F.lit(2.0**64)).cast("bigint")).otherwise(F.lit((1 << 63) - 1))
    top = F.coalesce(top, F.lit((1 << 63) - 1))  # never null, which else is tested line by line
    runs = long.select("h1", "b", top.alias("top"), F.explode_outer(starts).alias("start"))
    runs = runs.select("h1", "top", F.substring("b", F.col("start"), F.lit(_UNIT * (RUN + SHINGLE - 1))).alias("b"))
    placed = runs.select("h1", "top", "b", F.explode_outer(F.sequence(F.lit(1), F.octet_length("b") - _UNIT * SHINGLE + 1, F.lit(_UNIT))).alias("at"))
    hashed = placed.select("h1", "top", F.xxhash64(F.substring("b", F.col("at"), F.lit(_UNIT * SHINGLE))).alias("t"))
    binned = hashed.where("t <= top").select("h1", "t", F.pmod("t", F.lit(BINS)).alias("bin"))
    least = binned.groupBy("h1").agg(*[F.min(F.when(F.col("bin") == k, F.col("t"))).alias(f"m{k}") for k in range(BINS)])
    return least.select("h1", F.array(*[F.col(f"m{k}") for k in range(BINS)]).alias("least"))


def _bands(least: str) -> Column:
    """Keys of the pairs of neighbouring bins; null where both are empty."""
    two = lambda k: (F.get(least, F.lit(k)), F.get(least, F.lit(k + 1)))
    return F.array(*[F.when(F.coalesce(*two(k)).isNotNull(), F.xxhash64(F.lit(k), *two(k))) for k in range(0, BINS, 2)])


def _plausible(pairs: DataFrame, marks: DataFrame) -> DataFrame:
    """Pairs whose signatures agree in :data:`AGREE` bins."""
    met = pairs.join(marks.select(F.col("h1").alias("b"), F.col("least").alias("y")), "b")
    met = spread_join(met, marks.select(F.col("h1").alias("a"), F.col("least").alias("x")), "a", "b", pairs)
    return met.where(_same_bins("x", "y") >= AGREE).select("a", "b")


def _verified(pairs: DataFrame, lines: DataFrame, percent: int) -> DataFrame:
    """The rows of ``pairs`` (a, b, ...) whose whole sets are similar enough; ``lines`` (h1, line).  Each a's set is made once."""
    hubs = lines.join(pairs.select(F.col("a").alias("h1")).distinct(), "h1", "left_semi").select(F.col("h1").alias("a"), _set(F.col("line")).alias("sa"))
    met = pairs.join(lines.select(F.col("h1").alias("b"), "line"), "b")
    # a row of its own, else the optimizer makes the set once for each place where it is named
    sized = spread_join(met, hubs, "a", "b", pairs, wide=True).select(*pairs.columns, "sa", F.explode(F.array(_set(F.col("line")))).alias("sb"))
    both = F.size(F.array_intersect("sa", "sb"))
    return sized.where((100 + percent) * both >= percent * (F.size("sa") + F.size("sb"))).select(*pairs.columns)


def _bounded(lines: DataFrame) -> DataFrame:
    """(h1, n, b0, b1, ...): the size of a line's set, and bits that tell whether an odd number of its shingles falls on them.

    Each bit in which two sets differ needs a shingle that only one of them has, so the number of such bits
    bounds from below how far two sets are apart.
    """
    own = lines.select("h1", F.explode_outer(_set(F.col("line"))).alias("t"))
    own = own.select("h1", F.pmod(F.shiftright("t", 6), F.lit(PARITIES)).alias("w"), F.expr("shiftleft(1L, cast(t & 63 as int))").alias("bit"))
    bits = [F.bit_xor(F.when(F.col("w") == k, F.col("bit")).otherwise(F.lit(0).cast("bigint"))).alias(f"b{k}") for k in range(PARITIES)]
    return own.groupBy("h1").agg(F.count(F.lit(1)).cast("int").alias("n"), *bits)


def _near(percent: int) -> Column:
    """Whether sizes and bits of x and y leave a chance that their sets are similar enough."""
    x, y, both = F.col("x.n"), F.col("y.n"), F.expr("x.n + y.n")
    apart = sum((F.bit_count(F.col(f"x.b{k}").bitwiseXOR(F.col(f"y.b{k}"))) for k in range(1, PARITIES)), F.bit_count(F.col("x.b0").bitwiseXOR(F.col("y.b0"))))
    return (100 * F.least(x, y) >= percent * F.greatest(x, y)) & ((100 + percent) * (both - apart) >= 2 * percent * both)


def _same_bins(x: str, y: str) -> Column:
    """The number of bins in which two signatures agree."""
    return sum((F.get(x, F.lit(k)).eqNullSafe(F.get(y, F.lit(k))).cast("int") for k in range(1, BINS)), F.get(x, F.lit(0)).eqNullSafe(F.get(y, F.lit(0))).cast("int"))


def _likely(pairs: DataFrame, named: DataFrame, percent: int) -> DataFrame:
    """(a, b, bins) of the pairs that signatures, sizes and parity bits of both leave a chance."""
    x, y = (named.select(F.col("h1").alias(c), F.struct(*[k for k in named.columns if k != "h1"]).alias(s)) for c, s in (("a", "x"), ("b", "y")))
    met = spread_join(pairs.join(y, "b"), x, "a", "b", pairs)
    return met.where(_near(percent) & (_same_bins("x.least", "y.least") >= AGREE)).select("a", "b", _same_bins("x.least", "y.least").alias("bins"))


def _still_apart(shared: DataFrame, joined: DataFrame, marks: DataFrame, lines: DataFrame, percent: int) -> DataFrame:
    """(node, component) over the components of ``joined``: those to merge, as some list holds a similar pair of them.

    A line goes on if in one of its lists :data:`AGREE` of its bins are those of lines of other components.
    Lists of :data:`SHORT` lines at most are compared pair by pair.  The lines of longer ones meet by their
    shingles, which is exact for them: two similar sets share a shingle within the first
    n - ceil(percent * n) + 1 of each, in any one order of the shingles; here by number of lines, then by
    32 bits of the hash, which name a shingle in this step (two of one line's are the same with a chance of
    about 1e-5; sets are compared by 64 bits).  No pair leaves a join that sizes or parity bits exclude.
    """
    at = joined.select(F.col("node").alias("h1"), "component")
    placed = shared.where("n > 2").select("band", (F.col("n") > SHORT).alias("long"), "h1").join(at, "h1", "left")
    placed = placed.select("band", "long", "h1", F.coalesce("component", "h1").alias("comp"))
    mixed = placed.groupBy("band").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("band")
    placed = placed.join(mixed, "band", "left_semi").join(marks, "h1").select("band", "long", "h1", "comp", F.posexplode("least").alias("bin", "least"))
    cells = cut(placed.select("band", "long", "h1", "comp", F.xxhash64("band", "bin", "least").alias("cell")))
    met = cells.groupBy("cell").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi"), F.count(F.lit(1)).alias("n")).where("lo < hi").select("cell", "n")
    alike = spread_join(cells, cut(met), "cell", "h1", heavy="n").groupBy("band", "long", "h1", "comp").agg(F.count(F.lit(1)).alias("bins"))
    alike = cut(alike.where(F.col("bins") >= AGREE).select("band", "long", "h1", "comp"))
    named = alike.groupBy("h1", "comp").agg(F.max("long").alias("long"))
    named = cut(_bounded(lines.join(named, "h1", "left_semi")).join(named, "h1").join(marks, "h1"))

    def links(pairs: DataFrame) -> DataFrame:
        return _verified(pairs, lines, percent).select(F.col("comp_a").alias("a"), F.col("comp_b").alias("b")).distinct()

    def merged(pairs: DataFrame) -> DataFrame:
        x, y = (named.select(F.col("h1").alias(c), F.col("comp").alias(f"comp_{c}")) for c in "ab")
        pairs = cut(pairs.distinct().join(x, "a").join(y, "b").select("bins", "a", "b", "comp_a", "comp_b"))
        # the likeliest pair of each line first; most of the others are then of one component
        ends = pairs.select(F.explode(F.array("a", "b")).alias("h1"), F.struct(*pairs.columns).alias("best"))
        best = cut(ends.groupBy("h1").agg(F.max("best").alias("best")).select("best.*").distinct())
        some = components(links(best))
        x, y = (some.select(F.col("node").alias(f"comp_{c}"), F.col("component").alias(f"root_{c}")) for c in "ab")
        rest = pairs.join(x, "comp_a", "left").join(y, "comp_b", "left").where(F.coalesce("root_a", "comp_a") != F.coalesce("root_b", "comp_b"))
        rest = cut(rest.select(pairs.columns).join(best.select("a", "b"), ["a", "b"], "left_anti"))
        return some.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(links(rest))

    listed = alike.where("not long").select("band", "h1").join(named.drop("long"), "h1")
    x, y = listed.alias("x"), listed.alias("y")
    bins = _same_bins("x.least", "y.least")
    can = _near(percent) & (bins >= AGREE)
    met = x.join(y, (F.col("x.band") == F.col("y.band")) & (F.col("x.comp") < F.col("y.comp")) & can)
    pairs = met.select(F.least("x.h1", "y.h1").alias("a"), F.greatest("x.h1", "y.h1").alias("b"), bins.alias("bins"))
    texts = cut(lines.join(named.where("long").select("h1", "comp", "n"), "h1").withColumn("row", F.monotonically_increasing_id()))  # small numbers travel lighter than hashes
    if texts.isEmpty():
        return components(merged(pairs))

    own = texts.select("row", F.explode_outer(_set(F.col("line"))).alias("token")).select("row", F.shiftright("token", 32).cast("int").alias("token"))
    often = own.groupBy("token").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    placed = F.shiftleft(F.least("df", F.lit(32767).cast("bigint")), 32).bitwiseOR(F.col("token").cast("bigint").bitwiseAND(F.lit((1 << 32) - 1)))
    ordered = own.join(often, "token").select("row", placed.alias("token")).repartition("row").groupBy("row").agg(F.sort_array(F.collect_list("token")).alias("own"))
    # shingles of one line fill the front of the order and need no join
    sized = texts.select("row", "h1", "comp", "n").join(ordered, "row").withColumn("alone", F.col("n") - F.size("own"))
    length = F.col("n") - F.ceil(F.col("n") * percent / F.lit(100)).cast("int") + 1 - F.col("alone")
    prefix = sized.where(length > 0).select("h1", "comp", "n", "alone", F.posexplode(F.slice("own", F.lit(1), length)).alias("k", "token"))
    prefix = cut(prefix.select("h1", "comp", (F.col("n") - F.col("alone") - F.col("k")).alias("rest"), "token"))

    # the ends of each shingle's list
    ends = prefix.groupBy("token").agg(F.min(F.struct("h1", "comp")).alias("hub"), F.max(F.struct("h1", "comp")).alias("far"), F.count(F.lit(1)).alias("n"))
    met = spread_join(prefix, cut(ends.where("hub.h1 < far.h1")), "token", "h1", heavy="n").select("h1", "comp", F.explode(F.array("hub", "far")).alias("end"))
    met = met.where("comp <> end.comp").select(F.least("h1", "end.h1").alias("a"), F.greatest("h1", "end.h1").alias("b"))
    some = components(merged(pairs.unionByName(_likely(cut(met.distinct()), named, percent))))

    # all others of a list that are still apart
    now = prefix.join(some.select(F.col("node").alias("comp"), "component"), "comp", "left")
    now = now.select("h1", "rest", "token", F.coalesce("component", "comp").alias("comp"))
    mixed = now.groupBy("token").agg(F.min("comp").alias("lo"), F.max("comp").alias("hi")).where("lo < hi").select("token")
    now = cut(now.join(mixed, "token", "left_semi").join(named.drop("comp", "long", "least"), "h1"))
    x, y = now.alias("x"), now.alias("y")
    can = ((100 + percent) * F.least("x.rest", "y.rest") >= percent * F.expr("x.n + y.n")) & _near(percent)
    met = x.join(y, (F.col("x.token") == F.col("y.token")) & (F.col("x.comp") < F.col("y.comp")) & can)
    met = met.select(F.least("x.h1", "y.h1").alias("a"), F.greatest("x.h1", "y.h1").alias("b"))
    more = merged(_likely(cut(met.distinct()), named, percent))
    return components(some.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))


def _similar(docs: DataFrame, percent: int) -> DataFrame:
    """(h1, component) of the lines that are similar to another."""
    signed = cut(signatures(docs))
    banded = signed.select("h1", F.explode(_bands("least")).alias("band")).where("band is not null")
    hubs = cut(banded.groupBy("band").agg(F.min("h1").alias("hub"), F.max("h1").alias("far"), F.count(F.lit(1)).alias("n")).where("hub < far").drop("far"))
    common = maybe_held(banded, "band", cut(id_filter(hubs, "band")))  # most bands are those of one line
    shared = cut(spread_join(common, hubs, "band", "h1", heavy="n").select("band", "hub", "n", "h1"))
    several = cut(shared.select("h1").distinct())
    marks = cut(maybe_held(signed, "h1", cut(id_filter(several, "h1"))).join(several, "h1", "left_semi"))
    star = cut(_plausible(cut(shared.where("hub <> h1").select(F.col("hub").alias("a"), F.col("h1").alias("b")).distinct()), marks))

    # the candidates' text, read once more from the documents
    wanted = star.select(F.explode(F.array("a", "b")).alias("h1")).unionByName(shared.where("n > 2").select("h1")).distinct()
    wanted = cut(wanted)
    near = maybe_held(_lines(docs).select(F.xxhash64("line").alias("h1"), "line"), "h1", cut(id_filter(wanted, "h1")))
    lines = cut(near.groupBy("h1").agg(F.first("line").alias("line")).join(wanted, "h1", "left_semi"))
    joined = components(_verified(star, lines, percent))
    more = cut(_still_apart(shared, joined, marks, lines, percent))
    merged = joined.join(more.select(F.col("node").alias("component"), F.col("component").alias("root")), "component", "left")
    final = merged.select("node", F.coalesce("root", "component").alias("component")).unionByName(more.join(joined, "node", "left_anti"))
    return final.withColumnRenamed("node", "h1")


def duplicate_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """(doc_id, th, pos) of each line to remove: all of its component but the first."""
    keys = cut(_lines(docs).select("doc_id", "th", "pos", F.xxhash64("line").alias("h1"), F.xxhash64(F.lit(7), "line").alias("h2")))
    equal = keys.groupBy("h1", "h2").agg(F.count(F.lit(1)).alias("times")).where("times > 1").groupBy("h1").agg(F.sum("times").alias("times"))
    named = cut(equal.join(_similar(docs, percent), "h1", "full").select("h1", F.coalesce("times", F.lit(1)).alias("times"), "component"))
    # the occurrences of these lines, by component or else by both hashes
    other = F.when(F.col("component").isNull(), F.col("h2")).otherwise(F.lit(0))
    loc = F.struct("doc_id", "th", "pos").alias("loc")
    rows = cut(spread_join(keys, named, "h1", "doc_id", heavy="times").select(F.coalesce("component", "h1").alias("c1"), other.alias("c2"), loc))
    keep = cut(rows.groupBy("c1", "c2").agg(F.min("loc").alias("keep"), F.count(F.lit(1)).alias("n")).where("n > 1"))
    return spread_join(rows, keep, "c1", "loc", heavy="n", also=["c2"]).where(F.col("loc") != F.col("keep")).select("loc.*")


def dedup_lines(docs: DataFrame, percent: int = PERCENT) -> DataFrame:
    """``docs`` with cleaned ``text``, and n_lines and n_dropped of each row in a struct ``__lines``.

    Only documents that lose a line are shuffled with their text.
    """
    gone = duplicate_lines(docs, percent).groupBy("doc_id", "th").agg(F.collect_set("pos").alias("__gone"))
    gone = cut(gone.select(F.col("doc_id").alias("__id"), F.col("th").alias("__th"), "__gone"))
    held = cut(id_filter(gone, "__id"))
    text = F.col("text").cast("string")
    none = F.array().cast("array<int>")
    named = docs.withColumn("__key", F.col("doc_id").cast("long"))
    still = maybe_held(named, "__key", held, keep=False).drop("__key").withColumn("__gone", none)
    hit = maybe_held(named, "__key", held).join(gone.hint("shuffle_hash"), (F.col("__key") == F.col("__id")) & (F.xxhash64(text) == F.col("__th")), "left")
    hit = hit.select(*docs.columns, F.coalesce("__gone", none).alias("__gone"))
    parts = still.unionByName(hit).withColumn("__all", F.coalesce(F.split(text, "\n"), F.array().cast("array<string>")))
    left = F.array_except(F.sequence(F.lit(0), F.size("__all") - 1), F.col("__gone"))
    cleaned = F.when(F.size("__gone") > 0, F.array_join(F.transform(left, lambda i: F.get(F.col("__all"), i)), "\n")).otherwise(text)
    counts = F.struct(F.size("__all").cast("long").alias("n_lines"), F.size("__gone").cast("long").alias("n_dropped"))
    return parts.select(*[cleaned.alias(c) if c == "text" else F.col(c) for c in docs.columns], counts.alias("__lines"))
