"""Near-duplicate lines by a segment-partition edit join. DataFrame functions only.

Lines within edit distance t share one of t+1 segments of the shorter line, near its place. Each line is indexed by
its own segments under its length, and probes the lengths from its own down to t less with the substrings
that alignment allows. Only keys that different lines share are looked at again. The join carries ids, lengths
and 64-bit signatures, deals large keys out in parts, and leaves pairs that a banded bit-parallel automaton decides: one
word of 2t+1 bits that slides along the diagonal.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import fresh, materialize
from .graph import components

EDITS = 2
#: A line may differ by one edit per so many characters of the shorter line, EDITS at most; shorter lines go only for equal ones.
PER_EDIT = 10
#: Lines with fewer characters take no part at all; blank lines never do.
LEAST = 1
#: Live keys are broadcast up to this many (16 MB); beyond, they are joined by a shuffle of keys and ids.
BROADCAST_KEYS = 1_000_000
#: Lines of one task of a key's join; keys with more are dealt out in parts of this size.
PART = 512


def radius(length: int, edits: int = EDITS) -> int:
    """Edits within which a line is near, by the characters of the shorter line."""
    return min(edits, length // PER_EDIT)


def segment(length: Column, i: Column, edits: int) -> tuple[Column, Column]:
    """(start from 1, length) of segment `i` (from 0) of edits+1 of a line of `length`; later ones get what is left over."""
    q, r = F.floor(length / (edits + 1)).cast("int"), (length % (edits + 1)).cast("int")
    return q * i + F.greatest(F.lit(0), r - (edits + 1 - i)) + 1, q + F.when(r > edits - i, 1).otherwise(0)


def probe_shifts(i: int, gap: int, edits: int) -> range:
    """By how much a line that is `gap` longer may carry segment `i` (from 0) away from the segment's place."""
    low = max(-i, gap - (edits - i))
    high = min(i, gap + (edits - i))
    return range(low, high + 1)


def probes_of(own: Column, edits: int) -> Column:
    """The probes of a line of length `own`, as numbers that `with_keys` takes apart: for each length that the line may have as the
    longer one, the segments of that length in all places that its radius allows."""
    span = 2 * edits + 1
    parts = []
    for t in range(1, edits + 1):
        for gap in range(t + 1):
            codes = [((t * (edits + 1) + gap) * (edits + 1) + i) * span + shift + edits for i in range(t + 1) for shift in probe_shifts(i, gap, t)]
            fits = (own - gap >= t * PER_EDIT) if t == edits else (own - gap).between(t * PER_EDIT, (t + 1) * PER_EDIT - 1)
            parts.append((t, codes, fits))
    longest = [c for t, codes, _ in parts if t == edits for c in codes]
    some = F.concat(*[F.when(fits, F.array(*map(F.lit, codes))).otherwise(F.array().cast("array<int>")) for _, codes, fits in parts])
    return F.when(own >= edits * (PER_EDIT + 1), F.array(*map(F.lit, longest))).otherwise(some)


def with_keys(lines: DataFrame, edits: int) -> DataFrame:
    """`lines` (with `line`), a row per `key` and `role`: role 1 of the line's own segments, 0 of other substrings that it probes with.

    A probe at the segment's own place, of the line's own length, is the segment itself and is not repeated. In lines
    of one byte a character, places are found without counting characters; the bytes hashed are the same.
    """
    measured = lines.withColumns({"own": F.length("line"), "raw": F.col("line").cast("binary"), "plain": F.length("line") == F.octet_length("line")}).where(F.col("own") >= PER_EDIT)
    # one row per probe first, then one small expression for all: unrolled, it is too long for the JVM to compile
    span, one = 2 * edits + 1, edits + 1
    dealt = measured.select("*", F.explode(probes_of(F.col("own"), edits)).alias("probe"))
    whole = lambda by, of: F.expr(f"probe div {by} % {of}").cast("int")
    dealt = dealt.select("*", whole(span * one * one, one).alias("t"), whole(span * one, one).alias("gap"), whole(span, one).alias("i"), (F.col("probe") % span - edits).alias("shift"))
    dealt = dealt.select("*", (F.col("own") - F.col("gap")).alias("target"))
    start, size = segment(F.col("target"), F.col("i"), F.col("t"))
    dealt = dealt.select("*", (start + F.col("shift")).alias("at"), size.alias("size"))
    piece = F.when(F.col("plain"), F.substring("raw", F.col("at"), F.col("size"))).otherwise(F.substring("line", F.col("at"), F.col("size")).cast("binary"))
    role = ((F.col("gap") == 0) & (F.col("shift") == 0)).cast("int")
    return dealt.select(*lines.columns, F.xxhash64((F.col("target") * one + F.col("t")) * one + F.col("i"), piece).alias("key"), role.alias("role"))


def letters(c: str) -> Column:
    """The characters of a text; the empty text is split into one empty piece, which is left out."""
    return F.filter(F.split(c, ""), lambda x: x != "")


def signature(line: str) -> Column:
    """64 parities of a line's pairs of neighbouring characters. An edit changes four pairs at most, so lines within e edits differ in 4e bits at most."""
    begin = F.struct(F.lit("").alias("last"), F.lit(0).cast("bigint").alias("bits"))
    bit = lambda last, c: F.call_function("shiftleft", F.lit(1).cast("bigint"), F.pmod(F.xxhash64(last, c), F.lit(64)).cast("int"))
    return F.aggregate(letters(line), begin, lambda acc, c: F.struct(c.alias("last"), acc["bits"].bitwiseXOR(bit(acc["last"], c)).alias("bits")), lambda acc: acc["bits"])


def with_distance(pairs: DataFrame, a: str, b: str, edits: int) -> DataFrame:
    """`pairs` with `distance`: that of columns `a` and `b` if it is at most `edits`, else edits + 1.

    What the lines begin and end with in common is left out first, which changes no distance. The lines' characters are columns
    of their own, so that they are cut once a pair and not once a step.
    """
    left, right, same = fresh(pairs, "left_letters", "right_letters", "same")
    cut = pairs.withColumns({left: letters(a), right: letters(b)})
    for _ in range(2):  # from the front, and from the back of what is left
        cut = cut.withColumn(same, common(F.col(left), F.col(right)))
        rest = lambda c: F.reverse(F.slice(c, F.col(same) + 1, F.greatest(F.size(c) - F.col(same), F.lit(0))))
        cut = cut.withColumns({left: rest(left), right: rest(right)})
    return cut.select(*pairs.columns, bit_distance(F.col(left), F.col(right), edits).alias("distance"))


def common(left: Column, right: Column) -> Column:
    """How many characters two arrays of them begin with in common."""
    differ = F.array_position(F.zip_with(left, right, lambda x, y: ~x.eqNullSafe(y)), True)
    return F.when(differ > 0, differ.cast("int") - 1).otherwise(F.size(left))


def bit_distance(left: Column, right: Column, edits: int) -> Column:
    """Edit distance of two arrays of characters if it is at most `edits`, else edits + 1.

    One 2*edits+1 bit automaton per number of errors, Ukkonen's band: bit d of state e is set if the first j
    characters of the right match the first j + d - edits of the left with at most e errors. Words advance by shifts and
    masks, a character of the right at a time.
    """
    width = 2 * edits + 1
    full = (1 << width) - 1
    state0 = []
    for e in range(edits + 1):  # before any character of b: d - edits characters of a are e errors away
        state0.append(sum(1 << d for d in range(edits, min(width, edits + e + 1))))
    begin = F.struct(F.lit(1).alias("j"), *[F.lit(s).alias(f"s{e}") for e, s in enumerate(state0)])

    def step(acc: Column, c: Column) -> Column:
        j = acc["j"]
        match = F.lit(0)
        for d in range(width):  # bit d: character j + d - edits of a (from 1) is c
            p = j + (d - edits)
            match = match.bitwiseOR(F.when((p >= 1) & (p <= F.size(left)) & (F.get(left, p - 1) == c), 1 << d).otherwise(0))
        new = []
        for e in range(edits + 1):
            s = acc[f"s{e}"]
            word = s.bitwiseAND(match)  # c matches
            if e:
                before = acc[f"s{e - 1}"]
                word = word.bitwiseOR(before)  # c replaces a character of a
                word = word.bitwiseOR(F.shiftright(before, 1))  # c is added
                word = word.bitwiseOR(F.shiftleft(new[e - 1], 1))  # a character of a is left out
            new.append(word.bitwiseAND(full))
        return F.struct((j + 1).alias("j"), *[w.alias(f"s{e}") for e, w in enumerate(new)])

    def finish(acc: Column) -> Column:
        at = F.size(left) - (acc["j"] - 1) + edits
        out = F.lit(edits + 1)
        for e in reversed(range(edits + 1)):
            out = F.when((at >= 0) & (at < width) & (F.expr("1") == F.call_function("shiftright", acc[f"s{e}"], at).bitwiseAND(F.lit(1))), e).otherwise(out)
        return out

    return F.aggregate(right, begin, step, finish)


def lines_of(docs: DataFrame) -> DataFrame:
    """rid (of the row), doc_id, pos, line and its 128-bit name (h1, h2), of the lines that take part."""
    text = F.coalesce(F.col("text"), F.lit(""))
    rows = docs.select(row_name().alias("rid"), F.col("doc_id").cast("bigint").alias("doc_id"), F.split(text, "\n").alias("lines"))
    out = rows.select("rid", "doc_id", F.posexplode("lines").alias("pos", "line")).where(F.length("line") >= LEAST)
    return out.select("rid", "doc_id", "pos", "line", F.xxhash64("line").alias("h1"), F.xxhash64(F.lit("second"), "line").alias("h2"))


def row_name() -> Column:
    """Name of a row: of its doc_id and text. Rows with equal ones are one."""
    return F.xxhash64(F.col("doc_id").cast("bigint"), F.coalesce(F.col("text"), F.lit("")))


def live_lines(lines: DataFrame, edits: int) -> DataFrame:
    """id, line, own (its length), bits (its signature) and keys (key, role) of the different `lines` (id, line) that share a key with another."""
    live = with_keys(lines, edits).groupBy("key").agg(F.min("id").alias("lo"), F.max("id").alias("hi"), F.max("role").alias("role")).where("lo <> hi and role = 1").select("key")
    live = materialize(live, "livekeys")
    keys = F.collect_set(F.struct("key", "role")).alias("keys")
    if live.count() <= BROADCAST_KEYS:
        once = with_keys(lines, edits).join(F.broadcast(live), "key").groupBy("id").agg(F.first("line").alias("line"), keys)
    else:  # keys are shuffled without their lines, which follow for those that are hit
        hits = materialize(with_keys(lines, edits).select("key", "role", "id").join(live, "key").groupBy("id").agg(keys), "livehits")
        once = lines.join(hits.select("id"), "id", "left_semi").groupBy("id").agg(F.first("line").alias("line")).join(hits, "id")
    return materialize(once.select("id", "line", F.length("line").alias("own"), signature("line").alias("bits"), "keys"), "livelines")


def near_links(docs: DataFrame, edits: int = EDITS) -> DataFrame:
    """(a, b, distance): h1 of different lines within the radius of the shorter one, each pair once, and every such pair.

    Keys of more than PART lines are dealt out in parts: a task joins the lines of one part, by their own segments, with all lines of the key.
    """
    found = live_lines(lines_of(docs).select(F.col("h1").alias("id"), "line"), edits)
    posts = found.select("id", "own", "bits", F.inline("keys")).groupBy("key", "id", "own", "bits").agg(F.max("role").alias("role"))
    large = materialize(posts.groupBy("key").agg(F.count("*").alias("n")).where(F.col("n") > PART).select("key", F.ceil(F.col("n") / PART).cast("int").alias("parts")), "largekeys")
    n_large = large.count()
    if n_large:
        posts = posts.join(F.broadcast(large) if n_large <= BROADCAST_KEYS else large, "key", "left")
    else:
        posts = posts.withColumn("parts", F.lit(None).cast("int"))
    posts = posts.withColumn("parts", F.coalesce("parts", F.lit(1)))
    x = posts.where("role = 1").select("key", F.pmod(F.hash("id"), F.col("parts")).alias("part"), F.col("id").alias("a"), F.col("own").alias("na"), F.col("bits").alias("ba"))
    y = posts.select("key", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)).alias("part"), F.col("id").alias("b"), F.col("own").alias("nb"), F.col("bits").alias("bb"), F.col("role").alias("rb"))
    within = F.least(F.lit(edits), F.floor(x["na"] / PER_EDIT))
    pairs = x.join(
        y,
        (x["key"] == y["key"])
        & (x["part"] == y["part"])
        & ((x["na"] < y["nb"]) | ((x["na"] == y["nb"]) & ((x["a"] < y["b"]) | ((y["rb"] == 0) & (x["a"] != y["b"])))))
        & (y["nb"] - x["na"] <= within)
        & (F.bit_count(x["ba"].bitwiseXOR(y["bb"])) <= 4 * within),
    ).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()
    text = found.select("id", "line")
    both = pairs.join(text.select(F.col("id").alias("a"), F.col("line").alias("la")), "a").join(text.select(F.col("id").alias("b"), F.col("line").alias("lb")), "b")
    shorter = F.least(F.length("la"), F.length("lb"))
    # written before it is filtered: a filter pushed below would cut the lines into characters again at each step
    measured = materialize(with_distance(both, "la", "lb", edits).select("a", "b", "distance", F.least(F.lit(edits), F.floor(shorter / PER_EDIT)).alias("most")), "measured")
    return measured.where("distance <= most").select("a", "b", "distance")


def members(docs: DataFrame, edits: int = EDITS) -> DataFrame:
    """rid, pos, doc_id, near, class_doc, class_id, links and stays: every line of a class of two lines or more.

    A class is what near links reach; its first line, by doc_id (nulls last), row and place, stays. class_id is
    the smallest h1 of the class; links is the number of the line's near links (see near_links).
    """
    lines = materialize(lines_of(docs).select("rid", "doc_id", "pos", "h1", "h2"), "lines")
    place = F.struct(F.coalesce("doc_id", F.lit((1 << 63) - 1)).alias("doc"), F.col("rid").alias("rid"), F.col("pos").alias("pos"))
    exact = lines.groupBy("h1", "h2").agg(F.min(place).alias("at"), F.count("*").alias("n"))
    found = materialize(near_links(docs, edits), "nearlinks")
    ends = found.select(F.explode(F.array("a", "b")).alias("h1")).groupBy("h1").agg(F.count("*").alias("links"))
    roots = components(found.select("a", "b")).join(ends.withColumnRenamed("h1", "node"), "node").select(F.col("node").alias("h1"), "root", "links")
    named = materialize(exact.join(roots, "h1", "left").where("n > 1 or root is not null"), "classes")
    near = named.where("root is not null")
    heads = near.groupBy("root").agg(F.min("at").alias("head"))
    alone = named.where("root is null").select("h1", "h2", F.col("at").alias("head"), F.lit(False).alias("near"), F.col("h1").alias("class_id"), F.lit(0).cast("bigint").alias("links"))
    classes = near.join(heads, "root").select("h1", "h2", "head", (F.col("head") != F.col("at")).alias("near"), F.col("root").alias("class_id"), "links").unionByName(alone)
    both = lines.join(classes, ["h1", "h2"])
    stays = (F.col("head.rid") == F.col("rid")) & (F.col("head.pos") == F.col("pos"))
    return both.select("rid", "pos", "doc_id", "near", F.col("head.doc").alias("class_doc"), "class_id", "links", stays.alias("stays")).distinct()


def repeats(docs: DataFrame, edits: int = EDITS) -> DataFrame:
    """rid, pos, doc_id, near and class_doc: every line that an earlier line of its class stands for."""
    return members(docs, edits).where("not stays").select("rid", "pos", "doc_id", "near", "class_doc")


def drop_lines(docs: DataFrame, edits: int = EDITS, *, stats: bool = False) -> DataFrame:
    """`docs`, all rows and columns, each text without the lines that repeat an earlier line of the table, nearly or exactly.

    Lines end at newlines; blank ones stay, and short ones go only for closer copies (see `radius`). Rows that lose no line keep their text as it is, null
    included; a row may be left with an empty text. Rows with equal doc_id and text are one row: their lines
    never repeat one another. n_chars, where the table has it, is the new length. With `stats`, columns
    n_lines, n_dropped, n_near, class_ids and n_links are added: lines of the text as it came, those dropped,
    those of them that repeat an earlier line only nearly, the classes of its lines (those that stay included; by number, with commas), and the near links of its lines (see near_links).
    An empty table gives an empty one; extra columns of any name pass through.
    """
    own = members(docs, edits)
    out_of = ~F.col("stays")
    gone = (own if stats else own.where(out_of)).groupBy("rid").agg(
        F.collect_list(F.when(out_of, F.col("pos"))).alias("places"), F.count_if(out_of & F.col("near")).alias("close"), F.sort_array(F.collect_set("class_id")).alias("ids"), F.sum("links").alias("links")
    )
    rid, places, close, key, before, ids, links = fresh(docs, "rid", "places", "close", "key", "before", "ids", "links")
    gone = gone.select(F.col("rid").alias(key), F.when(F.size("places") > 0, F.col("places")).alias(places), F.col("close").alias(close), F.col("ids").alias(ids), F.col("links").alias(links))
    both = docs.withColumn(rid, row_name()).join(gone, F.col(rid) == F.col(key), "left")
    lines = F.split("text", "\n")
    kept = F.array_join(F.filter(lines, lambda x, i: ~F.array_contains(F.col(places), i)), "\n")
    untouched = F.col(places).isNull()
    out = both.withColumn(before, F.coalesce(F.size(lines), F.lit(0)).cast("bigint")) if stats else both
    out = out.withColumn("text", F.when(untouched, F.col("text")).otherwise(kept))
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.when(untouched, F.col("n_chars")).otherwise(F.length("text").cast(dict(docs.dtypes)["n_chars"])))
    if not stats:
        return out.select(*docs.columns)
    zero = F.lit(0).cast("bigint")
    return out.select(*docs.columns, F.col(before).alias("n_lines"), F.when(untouched, zero).otherwise(F.size(places)).cast("bigint").alias("n_dropped"), F.coalesce(close, zero).alias("n_near"), F.coalesce(F.array_join(ids, ","), F.lit("")).alias("class_ids"), F.coalesce(links, zero).alias("n_links"))
