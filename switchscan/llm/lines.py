"""Line deduplication by a segment-partition edit join.

Two lines are linked if their edit distance is at most ``EDITS``, and at most a
tenth of the longer line. If a line is cut into EDITS + 1 segments, EDITS edits
leave one untouched: each line indexes its segments by (length, place), and
looks up the substrings of its own that could be a segment of a line at most
EDITS shorter, within the few shifts that edits left and right of the segment
allow.

A segment that more than ``FEW`` lines have says little. Its lines are cut again,
into ``FINER`` segments of which EDITS edits spoil at most EDITS, so a linked
pair agrees in the others. Lines that agree with no other in so much are done;
the rest meet in blocks of their frequent segments.

Of the lines that share a key with another it is counted how often they have
each of some characters (an edit changes two of these counts by one at most), so
most pairs that only share a segment part without their texts. The others are
verified by a banded bit-parallel edit distance: a column of the band is
2 * EDITS + 1 bits, taken on by a few whole-number operations.

Equal lines are one line with a count before anything is joined. A line of a
document goes if an equal line stands earlier (in a document with a lower id, or
above it in the same), or if its text is linked with a text first seen earlier
(in the same document, with one that sorts first).

Only DataFrame functions are used.

Defined results: null and empty text have no lines; blank lines are kept and
never counted; rows that repeat an id each keep their first copy of a line; a
null id comes after all others; lines of any length are compared whole; other
columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from switchscan.llm.storage import materialize

EDITS = 2
#: Segments of lines that have a frequent one.
FINER = 4
#: Keys of at most FEW lines make pairs; the lines of others meet in blocks of about BLOCK lines.
FEW, BLOCK = 16, 256
#: Columns of the first look at two lines.
LOOK = 12
#: Characters that are counted, four at most, each up to 255.
TOLD = "eant"
#: Lines that are more than one in so many of all have their decisions broadcast: at most so many rows.
COMMON = 100_000


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _blank(line: Column) -> Column:
    # trimmed from the left alone, which ends at the first character of a line that has any
    return F.octet_length(F.ltrim(line, F.lit(" \t\r"))) == 0


def _hashes(line: Column) -> tuple[Column, Column]:
    return F.xxhash64(line), F.xxhash64(F.lit(7), line)


def _bounds(lines: DataFrame, edits: int) -> DataFrame:
    """Columns more: s{less}_{i}, where segment i of a line ``less`` characters shorter begins; kept apart, as many keys use them."""
    parts, n = edits + 1, F.col("n")
    for less in range(edits + 1):
        lines = lines.withColumn(f"d{less}", F.floor((n - less) / parts).cast("int")).withColumn(f"m{less}", (n - less) % parts)
    starts = [(F.col(f"d{less}") * i + F.greatest(F.col(f"m{less}") - (parts - i), F.lit(0))).alias(f"s{less}_{i}") for less in range(edits + 1) for i in range(parts + 1)]
    return lines.select("id", "line", "n", F.col("line").cast("binary").alias("bytes"), *starts)


def _either(keys: Callable[[Column], Column]) -> Column:
    """Keys from the bytes of lines whose characters are single bytes, which need no walk to a place, else from the characters; both give the same."""
    return F.when(F.octet_length("line") == F.col("n"), keys(F.col("bytes"))).otherwise(keys(F.col("line")))


def index_keys(edits: int) -> Column:
    def keys(line: Column) -> Column:
        at = [F.col(f"s0_{i}") for i in range(edits + 2)]
        return F.array(*[F.xxhash64("n", F.lit(i), F.substring(line, at[i] + 1, at[i + 1] - at[i])) for i in range(edits + 1)])

    return _either(keys)


def probe_keys(edits: int) -> Column:
    """Keys of all substrings that a segment of a line 0 to ``edits`` characters shorter can equal.

    With segment i untouched, at most i edits of those before it, and at most
    ``edits - i`` after it, can be needed if an earlier or later segment is not
    untouched as well; both bounds hold for some untouched segment. A substring
    that would reach out of the line has other bytes than any segment.
    """
    places = [(less, i, shift) for less in range(edits + 1) for i in range(edits + 1) for shift in range(max(-i, less - (edits - i)), min(i, less + (edits - i)) + 1)]

    def key(line: Column, less: int, i: int, shift: int) -> Column:
        start, stop = F.col(f"s{less}_{i}"), F.col(f"s{less}_{i + 1}")
        return F.xxhash64(F.col("n") - less, F.lit(i), F.substring(line, start + (shift + 1), stop - start))

    return _either(lambda line: F.array(*[key(line, *place) for place in places]))


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is worked out once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _rest_key(line: Column, n: Column, parts: int, spec: Column) -> Column:
    """What a line has in the place of another's characters outside segments p and q, the other being ``less`` shorter.

    The characters between the two stand ``shift`` further right, those after q
    ``less`` further right. Null where they reach out of the line.
    """
    length = n - spec["less"]
    short, spare = F.floor(length / parts).cast("int"), length % parts
    begin = lambda i: i * short + F.greatest(spare - (parts - i), F.lit(0))
    at = F.struct(begin(spec["p"]).alias("p0"), begin(spec["p"] + 1).alias("p1"), begin(spec["q"]).alias("q0"), begin(spec["q"] + 1).alias("q1"))

    def key(x: Column) -> Column:
        middle, shift = x["q0"] - x["p1"], spec["shift"]
        fits = (x["p1"] + shift >= 0) & (x["q0"] + shift <= n)
        pieces = [F.substring(line, F.lit(1), x["p0"]), F.substring(line, x["p1"] + shift + 1, middle), F.substring(line, x["q1"] + spec["less"] + 1, length - x["q1"])]
        return F.when(fits, F.xxhash64(length, spec["p"], spec["q"], *pieces))

    return _let(at, key)


def _specs(rows: list[tuple[int, int, int, int]]) -> Column:
    names = ("p", "q", "shift", "less")
    return F.array(*[F.struct(*[F.lit(v).alias(k) for k, v in zip(names, row)]) for row in rows])


def finer_index_keys(line: Column, n: Column, parts: int) -> Column:
    return F.transform(_specs([(p, q, 0, 0) for p in range(parts) for q in range(p + 1, parts)]), lambda s: _rest_key(line, n, parts, s))


def finer_probe_keys(line: Column, n: Column, parts: int, edits: int) -> Column:
    """For two spoilt segments; the edits move what follows the first by ``shift`` and what follows both by ``less``."""
    moves = [(shift, less) for less in range(edits + 1) for shift in range(-edits, edits + 1) if abs(shift) + abs(less - shift) <= edits]
    return F.transform(_specs([(p, q, *m) for p in range(parts) for q in range(p + 1, parts) for m in moves]), lambda s: _rest_key(line, n, parts, s))


def _codes(line: Column, start: Column, size: Column) -> Column:
    return F.transform(F.split(F.substring(line, start + 1, size), F.lit("")), lambda c: F.ascii(c))


def _band(x: Column, columns: int | None, edits: int) -> Column:
    """The band (up, down, dist) after so many columns, or all, of struct a, b, m, n: codes, and how many.

    Bit t of a column stands for the line ``t - edits`` off the diagonal; ``a``
    has ``edits`` codes in front that nothing equals, and as many after as are
    looked at. ``up`` and ``down`` are the places at which the distance rises or
    falls by one from the bit before. While the band's last line lies within
    ``a``, ``dist`` is followed along it, and then along the last character of ``a``.
    """
    width = 2 * edits + 1
    full = (1 << width) - 1

    def alike(i: Column) -> Column:
        def bits(c: Column) -> Column:
            out = F.lit(0)
            for t in range(width):
                out = out.bitwiseOR(F.when(F.get(x["a"], i + t) == c, 1 << t).otherwise(0))
            return out

        return F.struct(i.alias("i"), _let(F.get(x["b"], i), bits).alias("eq"))

    def step(now: Column, column: Column) -> Column:
        up, down, eq = now["up"], now["down"], column["eq"]
        along = (eq.bitwiseAND(up) + up).bitwiseXOR(up).bitwiseOR(eq).bitwiseOR(down).bitwiseAND(full)

        def onward(z: Column) -> Column:
            right = F.bitwise_not(z.bitwiseOR(up)).bitwiseOR(down).bitwiseAND(full)
            left, moved = z.bitwiseAND(up), F.shiftright(z, 1)
            more = F.when(z < 1 << (width - 1), 1).otherwise(0)
            if columns is None:
                last = x["m"] - edits - column["i"] + width - 2  # the bit of the last character
                place = F.when(last >= 0, F.pow(F.lit(2), last).cast("int")).otherwise(0)
                bit = lambda v: F.when(v.bitwiseAND(place) != 0, 1).otherwise(0)
                more = F.when(column["i"] < x["m"] - edits, more).otherwise(bit(right) - bit(left))
            return F.struct(F.bitwise_not(moved.bitwiseOR(right)).bitwiseOR(left).bitwiseAND(full).alias("up"), moved.bitwiseAND(right).alias("down"), (now["dist"] + more).alias("dist"))

        return _let(along, onward)

    start = F.struct(F.lit(full - (1 << edits) + 1).alias("up"), F.lit(0).alias("down"), F.lit(edits).alias("dist"))
    last = x["n"] - 1 if columns is None else F.lit(columns - 1)
    return F.aggregate(F.transform(F.sequence(F.lit(0), last), alike), start, step)


def distance(a: Column, b: Column, edits: int) -> Column:
    """Edit distance of two lines (structs of line, n), exact up to ``edits``; ``a`` is not longer, by ``edits`` at most.

    What the lines begin and end with alike is left out, in halving steps. A
    first look at the columns after the beginning ends it where the whole band
    is beyond ``edits`` already.
    """
    width, least = 2 * edits + 1, 2 * edits
    pad = lambda k: F.array(*[F.lit(-1)] * k)
    sizes = F.array(*[F.lit(1 << k) for k in range(1, 8)])

    def front(p: Column, d: Column) -> Column:
        size = F.floor(a["n"] / d).cast("int")
        same = (p + size <= a["n"] - least) & (F.substring(a["line"], p + 1, size) == F.substring(b["line"], p + 1, size))
        return p + F.when(same, size).otherwise(0)

    def nearest(z: Column) -> Column:
        """The least distance in a column of the band."""
        values = [z["dist"]]
        for t in range(width - 1, 0, -1):
            bit = lambda v, t=t: F.shiftright(v, t).bitwiseAND(1)
            values.append(values[-1] - bit(z["up"]) + bit(z["down"]))
        return F.least(*values)

    def after(p: Column) -> Column:
        def back(s: Column, d: Column) -> Column:
            size = F.floor(a["n"] / d).cast("int")
            of = lambda x: F.substring(x["line"], x["n"] - s - size + 1, size)
            return s + F.when((p + s + size <= a["n"] - least) & (of(a) == of(b)), size).otherwise(0)

        def rest(s: Column) -> Column:
            size = lambda x: x["n"] - p - s
            return F.struct(F.concat(pad(edits), _codes(a["line"], p, size(a)), pad(2 * edits)).alias("a"), _codes(b["line"], p, size(b)).alias("b"), size(a).alias("m"), size(b).alias("n"))

        look = F.struct(F.concat(pad(edits), _codes(a["line"], p, F.lit(LOOK + edits))).alias("a"), _codes(b["line"], p, F.lit(LOOK)).alias("b"))
        whole = _let(_let(F.aggregate(sizes, F.lit(0), back), rest), lambda x: _band(x, None, edits)["dist"])
        far = (a["n"] - p >= LOOK + 2 * edits) & (_let(_let(look, lambda x: _band(x, LOOK, edits)), nearest) > edits)
        return F.when(far, edits + 1).otherwise(whole)

    return _let(F.aggregate(sizes, F.lit(0), front), after)


def counted(line: Column) -> Column:
    """How often each character of ``TOLD`` occurs, a byte for each."""
    out = F.lit(0).cast("long")
    for k, c in enumerate(TOLD):
        n = F.octet_length(line) - F.octet_length(F.replace(line, F.lit(c), F.lit("")))
        out = out.bitwiseOR(F.shiftleft(F.least(n, F.lit(255)).cast("long"), 8 * k))
    return out


def _may_link(a: Column, b: Column, edits: int) -> Column:
    byte = lambda x, k: F.shiftright(x, 8 * k).bitwiseAND(255)
    return sum((F.abs(byte(a, k) - byte(b, k)) for k in range(1, len(TOLD))), F.abs(byte(a, 0) - byte(b, 0))) <= 2 * edits


def linked(a: Column, b: Column, edits: int) -> Column:
    """Whether two lines (structs of id, line, n, told) are linked."""
    allowed = F.least(F.lit(edits), F.floor(F.greatest(a["n"], b["n"]) / 10).cast("int"))
    alike = (a["id"] != b["id"]) & (F.abs(a["n"] - b["n"]) <= allowed) & _may_link(a["told"], b["told"], edits)
    apart = F.when(a["n"] <= b["n"], distance(a, b, edits)).otherwise(distance(b, a, edits))
    return F.when(alike, (allowed > 0) & (apart <= allowed)).otherwise(False)


def _rank(x: Column) -> Column:
    return F.struct(x["first_doc"].isNull(), x["first_doc"], x["line"])


def _sharing(live: DataFrame, edits: int) -> DataFrame:
    """(id) of the lines (id, line, n) that agree with another in all but ``edits`` of ``FINER`` segments; keys are counted, not paired."""
    line, n = F.col("line"), F.col("n")
    index = live.select("id", F.explode(finer_index_keys(line, n, FINER)).alias("key"), F.lit(True).alias("stored"))
    probe = live.select("id", F.explode(finer_probe_keys(line, n, FINER, edits)).alias("key"), F.lit(False).alias("stored"))
    keys = materialize(index.unionByName(probe).where("key is not null"), "line-finer")
    met = keys.groupBy("key").agg(F.min("id").alias("low"), F.max("id").alias("high"), F.max("stored").alias("stored")).where("stored and low <> high")
    return keys.join(met.select("key"), "key", "left_semi").select("id").distinct()


def losing_lines(lines: DataFrame, edits: int = EDITS) -> DataFrame:
    """(id) of the distinct ``lines`` (id, line, n, first_doc) that go for a linked one.

    A key of at most ``FEW`` lines meets its probes line by line. Of the lines
    of other keys, those that share enough with another (``_sharing``) meet in
    blocks: a key is cut by hash into blocks of about ``BLOCK`` lines, which meet
    blocks of its probes, and a line of a block is compared until one earlier is
    linked with it.
    """
    # an edit needs a longer line of 10, which can meet one of 9; shorter lines are never linked
    whole = lines.where(F.col("n") >= 9)
    long_enough = _bounds(whole, edits)
    index = long_enough.select("id", F.explode(index_keys(edits)).alias("key")).select("key", F.col("id").alias("a"))
    probe = long_enough.select("id", F.explode(probe_keys(edits)).alias("key")).select("key", F.col("id").alias("b"))
    heavy = materialize(index.groupBy("key").agg(F.count("*").alias("size")).where(F.col("size") > FEW), "line-heavy")
    # a frequent key stands for its lines (id -1): every line of it is a probe of it too
    stored = index.join(heavy, "key", "left_anti").unionByName(heavy.select("key", F.lit(-1).cast("long").alias("a")))
    met = materialize(stored.hint("shuffle_hash").join(probe, "key").where(F.col("a") != F.col("b")).select("a", "b").distinct(), "line-met")
    pairs = met.where("a >= 0").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()

    row = F.struct("id", "line", "n", "first_doc", "told").alias("row")
    # ids are written first, so that their size is known when the texts are fetched
    needed = materialize(pairs.select(F.col("a").alias("id")).union(pairs.select("b")).distinct(), "line-needed")
    # characters are counted of lines that met another alone: of all lines it takes longer than their keys
    texts = materialize(whole.join(needed, "id", "left_semi").withColumn("told", counted(F.col("line"))).select("id", "told", row), "line-texts")
    told_a, told_b = texts.select(F.col("id").alias("a"), F.col("told").alias("told_a")), texts.select(F.col("id").alias("b"), F.col("told").alias("told_b"))
    close = pairs.join(told_a, "a").join(told_b, "b").where(_may_link(F.col("told_a"), F.col("told_b"), edits)).select("a", "b")
    left, right = texts.select(F.col("id").alias("a"), F.col("row").alias("row_a")), texts.select(F.col("id").alias("b"), F.col("row").alias("row_b"))
    a, b = F.col("row_a"), F.col("row_b")
    compared = close.join(left, "a").join(right, "b").where(linked(a, b, edits))
    gone = compared.select(F.when(_rank(a) > _rank(b), F.col("a")).otherwise(F.col("b")).alias("id"))
    if not heavy.isEmpty():
        probing = materialize(met.where("a < 0").select(F.col("b").alias("id")), "line-probing")
        live = materialize(whole.join(probing, "id", "left_semi").withColumn("told", counted(F.col("line"))), "line-live")
        sharing = materialize(live.join(materialize(_sharing(live, edits), "line-share-ids"), "id", "left_semi").select("id", "line", "n", "told", row), "line-sharing")
        gone = gone.unionByName(_losing_in_blocks(sharing, heavy, edits))
    return gone.distinct()


def _losing_in_blocks(sharing: DataFrame, heavy: DataFrame, edits: int) -> DataFrame:
    """(id) of the lines that go for one they share a ``heavy`` key with."""
    cuts = heavy.select("key", F.ceil(F.col("size") / BLOCK).cast("int").alias("cuts"))
    bounded = _bounds(sharing, edits)
    members = bounded.select("id", F.explode(index_keys(edits)).alias("key")).join(cuts, "key").select("key", F.pmod(F.xxhash64("id"), F.col("cuts")).cast("int").alias("cut"), "id")
    members = materialize(members, "line-members")
    probing = bounded.select("id", F.explode(F.array_distinct(probe_keys(edits))).alias("key")).join(members.select("key", "cut").distinct(), "key")
    numbers = probing.groupBy("key", "cut").agg(F.ceil(F.count("*") / BLOCK).cast("int").alias("parts"))
    probing = materialize(probing.join(numbers, ["key", "cut"]).select("key", "cut", F.pmod(F.xxhash64("id"), F.col("parts")).cast("int").alias("part"), "id"), "line-probes")
    rows = sharing.select("id", "row")
    stored = members.join(rows, "id").groupBy("key", "cut").agg(F.collect_list("row").alias("stored"))
    probes = probing.join(rows, "id").groupBy("key", "cut", "part").agg(F.collect_list("row").alias("probing"))
    parts = int(sharing.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    gathered = probes.join(stored, ["key", "cut"]).repartition(parts, "key", "cut", "part")
    late = lambda some, others: F.transform(F.filter(some, lambda x: F.exists(others, lambda y: linked(x, y, edits) & (_rank(x) > _rank(y)))), lambda x: x["id"])
    return gathered.select(F.explode(F.array_distinct(F.concat(late("probing", "stored"), late("stored", "probing")))).alias("id"))


def dedup_lines(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", edits: int = EDITS) -> DataFrame:
    """One row a document: doc_id, n_lines, n_equal, n_near, dropped (0-based numbers of the lines that go, comma-joined)."""
    read = docs.select(F.monotonically_increasing_id().alias("rid"), F.col(id_col).alias("doc_id"), _lines(F.col(text_col)).alias("lines"))
    read = read.select("rid", "doc_id", F.posexplode("lines").alias("pos", "line"))
    # a document's first line stands for it even if blank
    read = read.withColumn("filled", ~_blank(F.col("line"))).where("filled or pos = 0")
    h1, h2 = _hashes(F.col("line"))
    rows = materialize(read.select("rid", "doc_id", "pos", F.when(F.col("filled"), h1).alias("h1"), F.when(F.col("filled"), h2).alias("h2")), "line-rows")

    each = docs.select(F.col(id_col).alias("doc_id"), F.explode(_lines(F.col(text_col))).alias("line")).where(~_blank(F.col("line")))
    distinct = each.groupBy("line").agg(F.min("doc_id").alias("first_doc"), F.count("*").alias("times"))
    lines = materialize(distinct.select(F.monotonically_increasing_id().alias("id"), "line", "first_doc", "times", F.char_length("line").alias("n"), h1.alias("h1"), h2.alias("h2")), "lines")
    near = materialize(losing_lines(lines, edits), "line-gone").withColumn("near", F.lit(True))
    decisions = lines.select("id", "h1", "h2", "first_doc", "times").join(near, "id", "left").where("times > 1 or near")
    decisions = materialize(decisions.select("h1", "h2", "first_doc", "times", F.coalesce("near", F.lit(False)).alias("near")), "line-decisions")
    total = lines.agg(F.sum("times")).first()[0] or 0
    common = F.broadcast(decisions.where(F.col("times") > total / COMMON))
    said = rows.where("h1 is not null")
    met = said.join(common, ["h1", "h2"]).unionByName(said.join(common.select("h1", "h2"), ["h1", "h2"], "left_anti").join(decisions.where(F.col("times") <= total / COMMON), ["h1", "h2"]))

    above = F.row_number().over(W.partitionBy("rid", "h1", "h2").orderBy("pos"))
    met = met.withColumn("equal", (above > 1) | ~F.col("doc_id").eqNullSafe(F.col("first_doc"))).where(F.col("equal") | F.col("near"))
    dropped = met.groupBy("rid").agg(
        F.count_if("equal").alias("n_equal"), F.count_if(~F.col("equal")).alias("n_near"), F.sort_array(F.collect_list("pos")).alias("gone")
    )
    counted = rows.groupBy("rid", "doc_id").agg(F.count("h1").alias("n_lines"))
    out = counted.join(dropped, "rid", "left")
    zero = F.lit(0).cast("long")
    return out.select("doc_id", "n_lines", F.coalesce("n_equal", zero).alias("n_equal"), F.coalesce("n_near", zero).alias("n_near"), F.coalesce(F.array_join("gone", ","), F.lit("")).alias("dropped"))


def without_lines(text: Column, dropped: Column) -> Column:
    """The text without the lines numbered in ``dropped``."""
    gone = F.split(dropped, ",")
    kept = F.filter(F.transform(_lines(text), lambda x, i: F.struct(i.alias("i"), x.alias("x"))), lambda s: ~F.array_contains(gone, s["i"].cast("string")))
    return F.when(text.isNotNull(), F.array_join(F.transform(kept, lambda s: s["x"]), "\n"))
