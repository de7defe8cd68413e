"""Line dedup by a segment-partition edit join, with DataFrame functions only.

A line goes if an equal line stands earlier (by doc_id, then place in the text), or if
a text within `edits` edits first occurs earlier. The second rule holds for lines of
`least` characters or more. Of each group the earliest line stays, so no chain of
edits needs to be followed.

Every distinct line of L characters is cut into edits + 1 even segments and indexed by
(L, segment, its text). A line probes the indexes of its own and of shorter
lengths with the substrings that a multi-match argument leaves. What meets is
verified with a banded bit-parallel edit distance. The lines of buckets of more than
`cap` lines are not paired: they meet where edits towards a pivot of the bucket make them equal.

Lines without a visible character stay and are never compared. A null text has no
lines and stays null. Rows with equal id and text count as one document; rows
without an id come last.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..store import discard, together
from .common import digest, materialise, unused

EDITS = 1
#: Edits of the registered query and of the pipeline.
WIDE_EDITS = 2
LEAST = 24
CAP = 16


def _stored(df: DataFrame) -> DataFrame:
    """The table written once. What its steps shuffle is over four times the input in all, so none of it outlasts its step."""
    return materialise(df, free=True)


def _places(edits: int) -> list[tuple[int, int, int]]:
    """(length difference, segment, shift) of the substrings that a line must probe."""
    out = []
    for d in range(edits + 1):
        for i in range(edits + 1):
            low, high = max(-i, d - (edits - i)), min(i, d + (edits - i))
            out += [(d, i, s) for s in range(low, high + 1)]
    return out


def _keys(text: Column, plain: Column, length: Column, edits: int) -> Column:
    """The index keys of a line, then its probes, null where there is none.

    A line of n characters has edits + 1 segments, the shorter ones first. One lambda goes
    over all places: written out, they make a method too large for the JVM to compile.
    `plain` has the bytes of a line whose characters are one byte each and is null for others: bytes
    are cut without counting characters from the start, and have the same hash.
    """
    m = edits + 1
    index = [(0, i, 0) for i in range(m)]
    spots = index + [x for x in _places(edits) if x not in index]

    def key(p: Column) -> Column:
        n = length - p["d"]
        size, long = F.floor(n / m), n % m
        start = (p["i"] * size + F.greatest(F.lit(0), long - (m - p["i"])) + 1 + p["s"]).cast("int")
        width = (size + F.when(long >= m - p["i"], 1).otherwise(0)).cast("int")
        own = (p["d"] == 0) & (p["s"] == 0)
        cut = lambda x: F.xxhash64(n, p["i"], F.substring(x, start, width))
        return F.when(own | ((start >= 1) & (n >= m)), F.when(plain.isNotNull(), cut(plain)).otherwise(cut(text)))

    return F.transform(F.array(*[F.struct(F.lit(d).alias("d"), F.lit(i).alias("i"), F.lit(s).alias("s")) for d, i, s in spots]), key)


def place_of() -> Column:
    """What orders documents: the id; for rows without one a large number that their texts decide, so that they come last and share no key."""
    return F.coalesce(F.col("doc_id").cast("long"), F.shiftrightunsigned(F.xxhash64(F.lit("no id"), "text"), 2).bitwiseOR(F.lit(1 << 62)))


def lines(docs: DataFrame) -> DataFrame:
    """doc, text hash and number of each visible line, its digest and text."""
    rows = docs.select(place_of().alias("doc"), F.xxhash64("text").alias("body"), "text")  # before the lines, or each line hashes the text
    rows = rows.select("doc", "body", F.posexplode(F.split("text", "\n")).alias("at", "line"))
    h1, h2 = digest(F.col("line"))
    return rows.where(F.length(F.btrim("line", F.lit(" \t\r\x0b\x0c"))) > 0).withColumns({"h1": h1, "h2": h2})


def _shared(x: Column, y: Column) -> Column:
    """How many characters two strings have in common at their start, by halving."""
    most = F.least(F.length(x), F.length(y))
    steps = F.transform(F.sequence(F.floor(F.log2(most + 1)).cast("int"), F.lit(0), F.lit(-1)), lambda i: F.call_function("shiftleft", F.lit(1), i))
    same = lambda n, k: (n + k <= most) & (F.substring(x, n + 1, k) == F.substring(y, n + 1, k))
    return F.aggregate(steps, F.lit(0), lambda n, k: F.when(same(n, k), n + k).otherwise(n))


def edit_distance(a: Column, b: Column, edits: int) -> Column:
    """Edit distance of two strings whose lengths differ by `edits` at most, or more than `edits` if it is more.

    What the strings have in common at their ends is taken off. Then an edit falls on the
    first and one on the last character of what is left, so with two edits or fewer all
    between must be equal; strings for which it is not differ by more.
    Every step binds its values in a one-element array, so that each is made once.
    """
    longer = F.length(a) >= F.length(b)
    held = F.array(F.struct(F.when(longer, a).otherwise(b).alias("p"), F.when(longer, b).otherwise(a).alias("q")))
    for _ in range(2):  # the second time from the end; the distance of the turned strings is the same
        held = F.transform(held, lambda h: F.struct(h["p"].alias("p"), h["q"].alias("q"), _shared(h["p"], h["q"]).alias("n")))
        held = F.transform(held, lambda h: F.struct(*[F.reverse(F.substring(h[x], h["n"] + 1, F.length(h[x]))).alias(x) for x in "pq"]))
    cores = lambda x: [F.substring(x, i, F.length(x) - j) for i in (1, 2) for j in (i - 1, i)]
    # an equal tail changes no distance and leaves no string shorter than the band
    cells = lambda h: F.struct(*[F.split(F.concat(h[x], F.lit(" " * (edits + 1))), "").alias(x) for x in "pq"])
    near = (lambda h: (F.length(h["p"]) <= 2) | F.arrays_overlap(F.array(*cores(h["p"])), F.array(*cores(h["q"])))) if edits <= 2 else (lambda h: F.lit(True))
    left = F.transform(held, lambda h: F.when(near(h), cells(h)))
    return F.get(F.transform(left, lambda h: F.when(h.isNull(), edits + 1).otherwise(_banded(h["p"], h["q"], edits))), 0)


def _banded(p: Column, q: Column, edits: int) -> Column:
    """The same over the characters of the longer and of the other string.

    The band of the dynamic program around the diagonal, 2 * edits + 1 cells wide, moves down by
    one cell a step; its vertical differences are the bits of a number.
    """
    width = 2 * edits + 1
    full, top, second = (1 << width) - 1, 1 << (width - 1), 1 << (width - 2)
    n, m = F.size(p), F.size(q)
    inverse = lambda x: F.lit(full).bitwiseXOR(x.bitwiseAND(F.lit(full)))

    def step(acc: Column, i: Column) -> Column:
        x = F.lit(0)
        for k in range(width):
            spot = i + (k - edits)
            x = x.bitwiseOR(F.when((spot >= 0) & (spot < n) & F.get(p, spot).eqNullSafe(F.get(q, i)), 1 << k).otherwise(0))
        vp, vn = acc["vp"], acc["vn"]
        d0 = (x.bitwiseAND(vp) + vp).bitwiseXOR(vp).bitwiseOR(x).bitwiseOR(vn).bitwiseAND(F.lit(full))
        hp, hn = vn.bitwiseOR(inverse(d0.bitwiseOR(vp))), d0.bitwiseAND(vp)
        down = F.shiftright(d0, 1)
        mark = F.call_function("shiftright", F.lit(second), F.greatest(F.lit(0), i - (n - edits)))
        lower = F.when(d0.bitwiseAND(F.lit(top)) == 0, 1).otherwise(0)
        along = F.when(hp.bitwiseAND(mark) != 0, 1).when(hn.bitwiseAND(mark) != 0, -1).otherwise(0)
        dist = acc["dist"] + F.when(i < n - edits, lower).otherwise(along)
        return F.struct(hn.bitwiseOR(inverse(down.bitwiseOR(hp))).cast("int").alias("vp"), down.bitwiseAND(hp).cast("int").alias("vn"), dist.cast("int").alias("dist"))

    start = F.struct(F.lit((full << edits) & full).cast("int").alias("vp"), F.lit(0).alias("vn"), F.lit(edits).alias("dist"))
    return F.aggregate(F.sequence(F.lit(0), m - 1), start, step)["dist"]


def _verified(pairs: DataFrame, texts: DataFrame, edits: int) -> DataFrame:
    """The pairs (u, v) whose texts are within the edits: the first places of the two."""
    held = pairs.join(texts.select(F.col("h1").alias("u"), F.struct("doc", "at", "line", "h2").alias("a")), "u").join(texts.select(F.col("h1").alias("v"), F.struct("doc", "at", "line", "h2").alias("b")), "v")
    near = held.where("a.line <> b.line").where(F.abs(F.length("a.line") - F.length("b.line")) <= edits)
    first = F.struct("a.doc", "a.at") < F.struct("b.doc", "b.at")
    later = F.when(first, F.struct(F.col("v").alias("h1"), F.col("b.h2").alias("h2"))).otherwise(F.struct(F.col("u").alias("h1"), F.col("a.h2").alias("h2")))
    return near.where(edit_distance(F.col("a.line"), F.col("b.line"), edits) <= edits).select(later.alias("x")).select("x.*")


def distinct_lines(docs: DataFrame, edits: int = EDITS, least: int = LEAST) -> DataFrame:
    """h1, h2, n, the first place (doc, at) and the keys of every distinct line."""
    rows = lines(docs).withColumn("size", F.length("line"))  # a column of its own: counting characters reads the line
    rows = rows.withColumn("plain", F.when(F.octet_length("line") == F.col("size"), F.col("line").cast("binary")))
    keys = F.when(F.col("size") >= least, _keys(F.col("line"), F.col("plain"), F.col("size"), edits))
    shift = F.lit(1 << 32).cast("decimal(11,0)")
    place = F.col("doc").cast("decimal(20,0)") * shift + F.col("at")
    named = [f"k{i}" for i in range(len({(0, i, 0) for i in range(edits + 1)} | set(_places(edits))))]
    flat = rows.select("h1", "h2", place.alias("place"), keys.alias("keys")).select("h1", "h2", "place", *[F.get("keys", F.lit(i)).alias(c) for i, c in enumerate(named)])
    # equal lines have equal keys, so that the largest of each is the key
    every = flat.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min("place").alias("place"), *[F.max(c).alias(c) for c in named])
    return every.select("h1", "h2", "n", F.floor(F.col("place") / shift).cast("long").alias("doc"), (F.col("place") % shift).cast("long").alias("at"), F.array_compact(F.array(*named)).alias("keys"))


def _listed(met: DataFrame) -> DataFrame:
    """All pairs u, v of the members h1 of each key."""
    lists = met.groupBy("key").agg(F.collect_list("h1").alias("p"))
    return lists.select(F.posexplode("p").alias("i", "u"), "p").select("u", F.explode(F.slice("p", F.col("i") + 2, F.size("p"))).alias("v"))


def _repairs(rows: DataFrame, edits: int) -> DataFrame:
    """The rows (h1, who, grp, pivot, form, cost, blanks) with `at`, where they leave their pivot, the character `own` there, and the forms that edits there make of them.

    Costs are in halves of an edit. A form is repaired towards its pivot in three ways, each for
    one edit: its character is replaced by the pivot's, left out, or the pivot's put before it.
    For half an edit the character is blanked, which two lines must do at one place for one
    replacement between them; such forms have an empty `own` and go on behind the blank.
    Both only as long as the cheapest form with as many blanks is still within the edits.
    A blank is a line feed; the line feed that closes each form is never touched. Of two edits side by side that make
    the same form in either order, or that one replacement makes too, one way is enough.
    """
    rows = rows.withColumns({"way": F.lit(-1), "was": F.lit(-1)}).withColumn("at", _shared(F.col("form"), F.col("pivot")))
    kept = rows
    own, aim = F.substring("form", F.col("at") + 1, F.lit(1)), F.substring("pivot", F.col("at") + 1, F.lit(1))
    head, tail = F.left("form", F.col("at")), F.substring("form", F.col("at") + 2, F.length("form"))
    leaves = F.col("form") != F.col("pivot")
    for i in range(edits):
        after_out = F.lit(i == 1) & (F.col("way") == 1) & (F.col("at") == F.col("was"))
        after_in = F.lit(i == 1) & (F.col("way") == 2) & (F.col("at") == F.col("was") + 1)
        again = (after_out & (own != F.substring("pivot", F.col("at") + 2, F.lit(1)))) | (after_in & (F.substring("form", F.col("at") + 2, F.lit(1)) != aim))
        allowed = [(own != "\n") & (aim != "\n") & ~again, (own != "\n") & ~after_in, (aim != "\n") & ~after_out]
        ways = [F.when(ok, F.struct(F.lit(k).alias("way"), x.alias("form"))) for k, (ok, x) in enumerate(zip(allowed, (F.concat(head, aim, tail), F.concat(head, tail), F.concat(head, aim, own, tail)), strict=True))]
        able = rows.where(leaves & (F.col("cost") + 2 + F.col("blanks") <= 2 * edits))
        made = able.select("h1", "who", "grp", "pivot", F.explode(F.array_compact(F.array(*ways))).alias("x"), (F.col("cost") + 2).alias("cost"), "blanks", F.col("at").alias("was"))
        rows = made.select("h1", "who", "grp", "pivot", "x.form", "cost", "blanks", "x.way", "was").withColumn("at", _shared(F.col("form"), F.col("pivot")))
        kept = kept.unionByName(rows)
    able = leaves & (own != "\n") & (F.col("cost") + 2 + F.col("blanks") <= 2 * edits)
    both = F.array(F.struct("form", "cost", "blanks", "at", own.alias("own")), F.when(able, F.struct(F.concat(head, F.lit("\n"), tail).alias("form"), (F.col("cost") + 1).alias("cost"), (F.col("blanks") + 1).alias("blanks"), (F.col("at") + 1).alias("at"), F.lit("").alias("own"))))
    return kept.select("h1", "who", "grp", "pivot", F.explode(F.array_compact(both)).alias("x")).select("h1", "who", "grp", "pivot", "x.*")


def _pivoted(rows: DataFrame, edits: int) -> DataFrame:
    """The rows (h1, grp, form, cost, blanks, at) with the pivot of their group, whose forms have their first `at` characters in common.

    The cheap forms vote: of each the starts of growing length count how many others have
    the same, and the form with most in all is the pivot. So it goes long with the most of them.
    """
    growth = F.transform(F.sequence(F.lit(0), F.floor(F.log2(F.length("form") + 1) * 2).cast("int")), lambda j: (F.lit(8) * F.pow(F.lit(2), j / 2)).cast("int"))
    starts = F.transform(F.filter(growth, lambda n: F.col("at") + n < F.length("form")), lambda n: F.xxhash64("grp", F.left("form", F.col("at") + n)))
    light = rows.where(F.col("cost") < edits).withColumn("own", F.xxhash64("grp", "form"))
    votes = light.select("grp", "own", F.explode(F.array_append(starts, F.col("own"))).alias("start"))
    counts = votes.groupBy("start").agg(F.count("*").alias("n"))
    scores = votes.join(counts, "start").groupBy("grp", "own").agg(F.sum("n").alias("n"))
    top = scores.groupBy("grp").agg(F.max(F.struct("n", "own")).alias("top")).select("grp", F.col("top.own").alias("own"))
    pivots = light.join(top, ["grp", "own"]).groupBy("grp").agg(F.min("form").alias("pivot"))
    return _stored(rows.drop("at").join(pivots, "grp"))


def _groups(hot: DataFrame) -> DataFrame:
    """h1 and grp of the lines in crowded buckets: all lines of a bucket have a group in common, buckets that share their most sociable lines become one group.

    The head of a bucket is its line with the most company. Heads that stand in buckets of
    more sociable heads hand their lines on to these, two times.
    """
    # a line has no more rows here than keys, so that a window over them is small
    members = _stored(hot.select("h1", "key", F.sum("n").over(Window.partitionBy("h1")).alias("company")))
    pivots = _stored(members.groupBy("key").agg(F.max(F.struct("company", "h1")).alias("top")))
    heads = pivots.select(F.col("top.h1").alias("h1")).distinct()
    above = _stored(members.join(heads, "h1", "left_semi").join(pivots, "key").groupBy("h1").agg(F.max("top").alias("up")))
    hop = lambda x, i: above.select(F.col("h1").alias(f"h{i}"), F.col("up.h1").alias(x))
    ends = pivots.select("key", F.col("top.h1").alias("h2")).join(hop("h3", 2), "h2").join(hop("grp", 3), "h3").select("key", "grp")
    return members.join(ends, "key").select("h1", "grp").distinct()


def _crowded(met: DataFrame, texts: DataFrame, cap: int, edits: int) -> tuple[DataFrame, DataFrame]:
    """Of lines that meet in crowded buckets: h1 and h2 of such as have an earlier line within the edits, and pairs u, v still to verify.

    Together the two hold all lines with an earlier one within the edits, but no two lines of
    a bucket are paired for being in it. Each group of buckets has a pivot, one of its
    lines. Two forms of lines that leave the pivot at different places are within k edits only
    if the one that leaves it first, repaired there for one edit, is within k - 1 of the other.
    Two that leave it at one place with different characters are so only if both with that
    character blanked, or one without it and the other, are within k - 1.
    So lines within the edits have forms that are equal and cost no more than the edits together,
    and the earliest line of a form at each cost answers for all. Forms that leave the pivot at
    one place with one character, or one blank, are paired with those of them that are still
    cheap, if these are few; if they are many, all get a pivot of their own. As a pivot goes
    with the most, these groups are small parts of their group, and the rounds are few.
    What the rounds find is read as one table.
    """
    # who: what the answer tells of a line, carried along so that forms need not look it up
    closed = texts.select("h1", F.struct("doc", "at", "h2").alias("who"), F.concat("line", F.lit("\n")).alias("form"))
    rows = _groups(met.where(F.col("n") > cap)).join(closed, "h1").withColumns({"cost": F.lit(0), "blanks": F.lit(0), "at": F.lit(0)})
    rows = _pivoted(rows, edits)
    light = F.col("cost") < edits
    seen, pairs = [], []
    while True:
        made = _stored(_repairs(rows, edits).withColumns({"f1": F.xxhash64("form"), "f2": F.xxhash64(F.lit(1), "form")}))
        seen.append(made)
        more = (F.col("form") != F.col("pivot")) & (F.col("own") != "\n") & (F.col("cost") + F.col("blanks") < 2 * edits)
        left = made.where(more).select("h1", "who", F.xxhash64("grp", "at", "own").alias("grp"), "form", "cost", "blanks", "at")
        sizes = left.groupBy("grp").agg(F.count_if(light).alias("n"), F.min("h1").alias("u"), F.max("h1").alias("v")).where("u <> v and n > 0").select("grp", "n")
        alike = _stored(left.join(sizes, "grp"))
        few = alike.where(F.col("n") <= cap)
        lists = few.where(light).groupBy("grp").agg(F.collect_list(F.struct("h1", "cost")).alias("p"))
        fit = F.filter("p", lambda y: (y["h1"] != F.col("h1")) & (y["cost"] + F.col("cost") < 2 * edits))
        pairs.append(_stored(few.join(lists, "grp").select(F.col("h1").alias("u"), F.explode(fit).alias("y")).select(F.least("u", "y.h1").alias("u"), F.greatest("u", "y.h1").alias("v")).distinct()))
        discard(rows)
        many = alike.where(F.col("n") > cap).drop("n")
        if many.isEmpty():
            break
        rows = _pivoted(many, edits)
        discard(alike)
    every = together(seen).select("h1", "who.*", "cost", "f1", "f2")
    forms = every.groupBy("f1", "f2", "h1", "h2", "doc", "at").agg(F.min("cost").alias("cost")).withColumn("place", F.struct("doc", "at"))
    halves = range(2 * edits + 1)
    least = [F.min(F.when(F.col("cost") <= c, F.col("place"))).alias(f"m{c}") for c in halves]
    firsts = forms.groupBy("f1", "f2").agg(F.count("*").alias("n"), *least).where("n > 1").drop("n")
    earlier = F.coalesce(*[F.when(F.col("cost") == c, F.col(f"m{2 * edits - c}")) for c in halves])
    return forms.join(firsts, ["f1", "f2"]).where(earlier < F.col("place")).select("h1", "h2"), together(pairs).distinct()


def near_lines(docs: DataFrame, known: DataFrame, edits: int = EDITS, cap: int = CAP) -> DataFrame:
    """h1, h2 of the distinct lines with an earlier line within the edits."""
    keyed = known.select("h1", F.explode("keys").alias("key"))
    shared = _stored(keyed.groupBy("key").agg(F.count("*").alias("n"), F.min("h1").alias("u"), F.max("h1").alias("v")).where("u <> v"))
    met = _stored(keyed.join(shared.where("n > 2").select("key", "n"), "key").distinct())
    some = _listed(met.where(F.col("n") <= cap))
    few = shared.where("n = 2").select("u", "v").unionByName(some).select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct()
    crowded = met.where(F.col("n") > cap)
    crowd = crowded.select("h1").distinct()
    wanted = few.select(F.col("u").alias("h1")).union(few.select("v")).union(crowd).distinct()
    spots = _stored(known.join(wanted, "h1", "left_semi").select("h1", "h2", "doc", "at"))
    where = docs.select(place_of().alias("doc"), "text")
    # a merge join at every size: what it moves is in proportion to the input
    found = where.join(spots.hint("merge"), "doc").select("h1", "h2", "doc", "at", F.get(F.split("text", "\n"), F.col("at").cast("int")).alias("line"))
    texts = _stored(found.where((F.xxhash64("line") == F.col("h1")) & (F.xxhash64(F.lit(1), "line") == F.col("h2"))))
    if crowded.isEmpty():
        return _verified(few, texts, edits).distinct()
    near, more = _crowded(met, texts, cap, edits)
    return _verified(few.union(more).distinct(), texts, edits).union(near).distinct()


def removals(docs: DataFrame, edits: int = EDITS, least: int = LEAST, cap: int = CAP) -> DataFrame:
    """doc, body, the numbers of the lines that go, and how many of them are exact and near repeats."""
    known = _stored(distinct_lines(docs, edits, least))
    near = _stored(near_lines(docs, known, edits, cap)).withColumn("near", F.lit(True))
    marked = known.select("h1", "h2", "n", F.col("doc").alias("first"), F.col("at").alias("first_at")).join(near, ["h1", "h2"], "left").where("n > 1 or near")
    rows = lines(docs).select("doc", "body", "at", "h1", "h2").join(marked, ["h1", "h2"])
    repeated = (F.col("doc") != F.col("first")) | (F.col("at") != F.col("first_at"))
    gone = rows.where(repeated | F.col("near")).select("doc", "body", "at", repeated.alias("exact")).distinct()
    return gone.groupBy("doc", "body").agg(F.array_sort(F.collect_list("at")).alias("removed"), F.count_if("exact").alias("n_exact"), F.count_if(~F.col("exact")).alias("n_near"))


def _beside(docs: DataFrame, columns: list, edits: int, least: int, cap: int) -> tuple[DataFrame, str, str, str]:
    """The columns with those of `removals`, and the names under which these stand."""
    doc, body, removed, exact, near = unused(docs, "doc", "body", "removed", "exact", "near")
    gone = removals(docs, edits, least, cap).withColumnsRenamed({"doc": doc, "body": body, "removed": removed, "n_exact": exact, "n_near": near})
    rows = docs.select(*columns, place_of().alias(doc), F.xxhash64("text").alias(body))
    return rows.join(gone, [doc, body], "left"), removed, exact, near


def line_report(docs: DataFrame, edits: int = EDITS, least: int = LEAST, cap: int = CAP) -> DataFrame:
    """doc_id, n_lines, n_exact, n_near and the numbers of the removed lines of every row."""
    n = F.when(F.col("text").isNull(), 0).otherwise(F.size(F.split("text", "\n"))).alias("n_lines")
    out, removed, exact, near = _beside(docs.select("doc_id", "text"), ["doc_id", n], edits, least, cap)
    none = F.array().cast("array<int>")
    return out.select("doc_id", "n_lines", F.coalesce(exact, F.lit(0)).alias("n_exact"), F.coalesce(near, F.lit(0)).alias("n_near"), F.coalesce(removed, none).alias("removed"))


def dedup_lines(docs: DataFrame, edits: int = EDITS, least: int = LEAST, cap: int = CAP, drop_emptied: bool = True) -> DataFrame:
    """All columns, the texts without the removed lines and n_chars brought up to date.

    With `drop_emptied`, rows all whose visible lines went are left out: what they hold stays elsewhere.
    """
    out, gone, _, _ = _beside(docs, [F.col(f"`{c}`") for c in docs.columns], edits, least, cap)
    removed = F.col(gone)
    parts = F.split("text", "\n")
    left = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), removed)
    text = F.when(removed.isNull(), F.col("text")).otherwise(F.array_join(F.transform(left, lambda i: F.get(parts, i)), "\n"))
    out = out.withColumn("text", text)
    if drop_emptied:
        out = out.where(removed.isNull() | (F.length(F.btrim("text", F.lit(" \t\r\n\x0b\x0c"))) > 0))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(removed.isNull(), F.col("n_chars")).otherwise(F.length("text").cast(docs.schema["n_chars"].dataType)))
    return out.select(*[F.col(f"`{c}`") for c in docs.columns])
