"""Personal data by bootstrapped contextual extraction, in DataFrame expressions alone.

Seeds are the matches of the base patterns (e-mail addresses, IP addresses, payment cards, telephone numbers) and *opaque*
runs: sixteen or more letters and digits, at least two digits and three letters, that touch no base match. Opaque runs only start the
search; they are reported where a learned pattern introduces them.

A text is a sequence of units: telephone-like runs, groups of digits, words, single marks. A place in it has five lexical
patterns: the one, two and three units to the left, the units on both sides, and the *affix*, the first four characters of
the unit with its class of characters and its length. Patterns with ``support`` distinct seeds are counted over the whole
corpus, with every instance that stands in their place, of whatever form. Patterns and instances make a graph that is
scored in rounds: a pattern's confidence is the smoothed share of its places that hold a good instance, an instance that
is no seed is as good as the confident patterns that introduce it (noisy or). Instances found so seed further patterns, which are
counted in their turn. Units in the place of a confident pattern that touch no base span are the added spans.

Places are counted once a text, so copies of a document don't vote. A unit that stands before all sorts of others and
seldom before a seed, as common words do, is no cue, and patterns that end with it leave the graph. So do patterns with
too many places that hold no good instance when they come up. All these counts are over all texts. They are pre-aggregated by
pattern and instance, which are known by 64-bit hashes.

Defined cases: null and empty texts have no spans; matches that fail their check are dropped without another try;
repeated rows are searched each; ties between spans go by start, then kind in the order given; an empty table gives no
rows.
"""

from __future__ import annotations

import re
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from peerplan.llm.common import discard, join_small, stash

#: Fixed order of kinds; spans that the method adds come last.
KINDS = ("email", "ip", "card", "phone")
ADDED = "id"

# Possessive and anchored forms of the base patterns: the same matches, without retries inside a run.
_EMAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
_IP = r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++"
_CARD = r"(?<![0-9])(?<![0-9][\x20-])[0-9](?:[\x20-]?[0-9]){13,}+"
_PHONE = r"\+[0-9][\x20().0-9-]+[0-9]"
#: Runs that may be seeds beside the base spans.
_OPAQUE = r"(?<![A-Za-z0-9])[A-Za-z0-9]{16,}+"
#: A text without it holds no seed. Only tests use it: the search counts over all texts.
_LIKELY = r"@[A-Za-z0-9-]|\+[0-9]|[0-9]\.[0-9]+\.[0-9]|[0-9](?:[\x20-]?[0-9]){13}|[A-Za-z][0-9]|[0-9][A-Za-z]"
#: White space is spelled out, and words that begin with neither digit nor plus come first: the same units, sooner.
_SPACE = r"\x20\t\n\x0b\f\r"
_MARKS = rf"{_SPACE}\"'=:,;()\[\]{{}}<>"
#: A unit: a telephone-like run, groups of digits, a word, a mark.
_UNIT = rf"(?:[^{_MARKS}0-9+][^{_MARKS}]*+|\+[0-9][\x20().0-9-]*[0-9]|[0-9]++(?:[\x20-][0-9]++)+(?![\p{{L}}\p{{N}}_@])|[^{_MARKS}]++|[{_MARKS.removeprefix(_SPACE)}])"
_RICH = "[0-9]|^[A-Z]{16}"
_BLOCK = 256
#: Up to so many words are sought in the texts one by one.
_FEW = 64


def _spans(text: Column, pattern: str) -> Column:
    """(start, end, value) of all matches, in code points: the pieces between the matches give the places."""
    pieces, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    empty = F.array().cast("array<struct<start:bigint,end:bigint,value:string>>")
    start = F.struct(F.lit(0).cast("bigint").alias("at"), empty.alias("out"))

    def step(acc: Column, pair: Column) -> Column:
        begin = acc["at"] + F.length(pair["piece"])
        end = begin + F.length(pair["value"])
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(F.struct(begin.alias("start"), end.alias("end"), pair["value"].alias("value")))).alias("out"))

    pairs = F.zip_with(F.slice(pieces, F.lit(1), F.size(found)), found, lambda p, v: F.struct(p.alias("piece"), v.alias("value")))
    return F.aggregate(pairs, start, step, lambda acc: acc["out"])


def _digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def _valid(kind: str, value: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: p.cast("double") <= 255)
    if kind == "card":
        return F.length(_digits(value)).between(14, 19) & F.call_function("luhn_check", _digits(value))
    if kind == "phone":
        return F.length(_digits(value)).between(10, 15)
    return F.lit(True)


def base_spans(text: Column) -> Column:
    """Checked base spans as (start, order, end, kind, value), sorted; each kind is sought only where it can occur."""
    empty = F.array().cast("array<struct<start:bigint,end:bigint,value:string>>")
    can = {"email": F.contains(text, F.lit("@")), "ip": text.rlike(r"[0-9]\.[0-9]+\.[0-9]"), "card": text.rlike(r"[0-9](?:[\x20-]?[0-9]){13}"), "phone": text.rlike(r"\+[0-9]")}

    def of_kind(i: int, kind: str, pattern: str) -> Column:
        found = F.when(can[kind], F.filter(_spans(text, pattern), lambda s: _valid(kind, s["value"]))).otherwise(empty)
        return F.transform(found, lambda s: F.struct(s["start"].alias("start"), F.lit(i).alias("order"), s["end"].alias("end"), F.lit(kind).alias("kind"), s["value"].alias("value")))

    found = F.array_sort(F.concat(*[of_kind(i, k, p) for i, (k, p) in enumerate(zip(KINDS, (_EMAIL, _IP, _CARD, _PHONE), strict=True))]))
    return F.when(can["email"] | text.rlike("[0-9]"), found).otherwise(F.array().cast("array<struct<start:bigint,order:int,end:bigint,kind:string,value:string>>"))


def _opaque_runs(text: Column, base: Column) -> Column:
    """Runs of letters and digits that may be seeds, beside the base spans."""
    empty = F.array().cast("array<struct<start:bigint,end:bigint,value:string>>")
    found = F.when(text.rlike("[0-9]") & text.rlike(r"[A-Za-z][0-9]|[0-9][A-Za-z]"), _spans(text, _OPAQUE)).otherwise(empty)

    def is_seed(s: Column) -> Column:
        digits = F.length(_digits(s["value"]))
        return (digits >= 2) & (F.length(s["value"]) - digits >= 3) & ~F.exists(base, lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"]))

    return F.filter(found, is_seed)


def _once(value: Column, then) -> Column:
    """``then`` of a value that is worked out once, however often it is used."""
    return F.get(F.transform(F.array(value), then), 0)


def _units(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(_UNIT), F.lit(0))


def _unit(piece: Column) -> Column:
    """A unit without the white space before it."""
    return F.ltrim(piece, F.lit(" \t\n\x0b\f\r"))


def _bare(unit: Column) -> Column:
    """A unit without other characters than letters and digits at its ends."""
    return F.regexp_replace(unit, r"^[^\p{L}\p{N}+]+|[^\p{L}\p{N}]+$", "")


def _affix(value: Column) -> Column:
    """Hash of the first four characters, the class and the length of a run of letters and digits; null for others.

    The run has a digit, or is capitals alone and long; a letter is among the four.
    """
    kind = F.when(value.rlike("^[A-Z0-9]+$"), "upper").when(value.rlike("^[a-z0-9]+$"), "lower").otherwise("both")
    fit = value.rlike(r"^[A-Za-z0-9]{8,}$") & value.rlike(_RICH) & F.substring(value, 1, 4).rlike("[A-Za-z]")
    return F.when(fit, F.xxhash64(F.lit("affix"), F.substring(value, 1, 4), kind, F.length(value)))


def _word(unit: Column) -> Column:
    """Hash of a unit as the left neighbour of a place."""
    return F.xxhash64(F.lit("word"), F.lower(unit))


def _start(unit: Column) -> Column:
    """What a text must hold, in any case, to hold the unit."""
    return F.substring(F.lower(unit), 1, 32)


def _can_be_instance(unit: Column) -> Column:
    return F.ascii(unit).between(97, 122) | unit.rlike(r"[\p{L}\p{N}]")


def _patterns(left: Column, right: Column, value: Column) -> Column:
    """(pattern, anchor, cue) of a place: hashes of the pattern and of the one unit by which its places are sought, and how that begins; no cue for an affix.

    ``left`` holds up to three units before the place, ``right`` the unit behind it or null.
    """
    last = F.get(left, F.size(left) - 1)
    run = lambda k: F.when(F.size(left) >= k, F.xxhash64(F.lit(f"left {k}"), *[F.lower(F.get(left, F.size(left) - i)) for i in range(1, k + 1)]))
    sides = F.when((F.size(left) > 0) & right.isNotNull(), F.xxhash64(F.lit("sides"), F.lower(last), F.lower(right)))
    found = [*[F.struct(p.alias("pattern"), _word(last).alias("anchor"), _start(last).alias("cue")) for p in (run(1), run(2), run(3), sides)]]
    found.append(F.struct(_affix(value).alias("pattern"), _affix(value).alias("anchor"), F.lit(None).cast("string").alias("cue")))
    return F.filter(F.array(*found), lambda x: x["pattern"].isNotNull() & x["anchor"].isNotNull())


def _instance(value: Column) -> Column:
    return F.xxhash64(F.lower(value))


def _seed_places(text: Column, spans: Column) -> Column:
    """(instance, patterns) of spans, from the units around them."""

    def place(s: Column) -> Column:
        before = lambda n: F.regexp_replace(F.substr(text, F.greatest(s["start"] - n + 1, F.lit(1)).cast("int"), F.least(s["start"], n).cast("int")), f"[^{_MARKS}]+$", "")
        last = lambda pieces: F.slice(pieces, F.greatest(F.size(pieces) - 2, F.lit(1)), F.lit(3))
        # The first unit of the stretch may be cut; if it is needed, all that stands before is read.
        left = _once(_units(before(F.lit(400).cast("bigint"))), lambda near: F.when((s["start"] <= 400) | (F.size(near) > 3), last(near)).otherwise(_once(_units(before(s["start"])), last)))
        behind = F.regexp_extract(F.substr(text, (s["end"] + 1).cast("int")), f"^[^{_MARKS}]*+\\s*+({_UNIT})", 1)
        found = _once(F.struct(left.alias("left"), behind.alias("behind")), lambda x: _patterns(x["left"], F.when(x["behind"] != "", x["behind"]), s["value"]))
        return F.struct(_instance(s["value"]).alias("instance"), found.alias("patterns"))

    return F.transform(spans, place)


@dataclass(frozen=True)
class Bootstrap:
    support: int = 3  # distinct good instances that a pattern must introduce
    cue: float = 0.01  # of the places behind a pattern's last left unit so many must be good,
    lift: float = 3.0  # and so many times the share of seeds among all places there
    confidence: float = 0.7  # (places with good instances) / (places + 1)
    rounds: int = 3  # of scoring, and of new patterns
    broadcast_rows: int = 200_000


def find_instances(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """One narrow row per document: the text's key, its base spans, and the places of its seeds."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.md5(text.cast("binary")).alias("key"), F.col(id_col).alias("doc_id"), text.alias("text"))
    rows = rows.withColumn("base", base_spans(F.col("text"))).withColumn("opaque", _opaque_runs(F.col("text"), F.col("base")))
    plain = lambda c: F.transform(c, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["value"].alias("value")))
    seeds = F.when((F.size("base") > 0) | (F.size("opaque") > 0), _seed_places(F.col("text"), F.concat(plain("base"), F.col("opaque"))))
    return stash(rows.select("key", "doc_id", "base", seeds.alias("seeds")), "instances")


def _met(rows: DataFrame, small: DataFrame, on, broadcast_rows: int) -> DataFrame:
    """A join with a table of a few numbers a row, sent to all tasks if its rows are few."""
    return rows.join(F.broadcast(small) if small.count() <= broadcast_rows else small, on)


def _holding(docs: DataFrame, text_col: str, words: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose text can hold one of the words, given by how they begin in lower case; null is a unit with an affix.

    The other rows hold none of them. A few words are sought one by one; of more, those with a digit only by whether the
    text has one. Where many are without, all rows stay.
    """
    begins = words.toDF("word").distinct()
    got = [r.word for r in begins.limit(_FEW + 1).collect()]
    classes = [r"[0-9]|[A-Z]{16}"] if len(got) > _FEW or None in got else []
    if len(got) > _FEW:
        got = [r.word for r in begins.filter("word IS NOT NULL AND NOT word RLIKE '[0-9]'").limit(_FEW + 1).collect()]
    # How a sigma is lowered depends on what follows it: the longest piece without one is sought.
    pieces = {max(re.split("[σς]", w), key=len) for w in got if w is not None}
    if len(got) > _FEW or "" in pieces:
        return docs
    can = [F.col(text_col).rlike(c) for c in classes]
    if pieces:
        # Shorter words first: they are the likelier ones.
        among = F.array(*[F.lit(p) for p in sorted(pieces, key=lambda p: (len(p), p))])
        can.append(_once(F.lower(F.col(text_col)), lambda low: F.exists(among, lambda w: F.contains(low, w))))
    return docs.filter(reduce(Column.__or__, can)) if can else docs.filter(F.lit(False))


def _each_unit(docs: DataFrame, text_col: str) -> DataFrame:
    """(key, at, unit, left1, left2, left3, behind) of every unit of every text."""
    # Exploding one array is how a column is worked out once and not again wherever it is used.
    rows = docs.filter(F.col(text_col) != "").select(F.md5(F.col(text_col).cast("binary")).alias("key"), F.explode(F.array(F.regexp_extract_all(F.col(text_col), F.lit(_UNIT), F.lit(0)))).alias("unit"))
    before = lambda k: F.concat(F.array(*[F.lit(None).cast("string")] * k), F.col("unit")).alias(f"left{k}")
    rows = rows.select("key", "unit", before(1), before(2), before(3), F.slice("unit", F.lit(2), F.size("unit")).alias("behind"))
    return rows.select("key", F.posexplode(F.arrays_zip("unit", "left1", "left2", "left3", "behind")).alias("at", "x")).select("key", "at", "x.*").filter("unit IS NOT NULL")


def _each_once(docs: DataFrame, text_col: str, instances: DataFrame) -> DataFrame:
    """(text) of all texts, each once. Texts whose hash no other row has stay where they are; of the others the first is kept."""
    shared = stash(instances.groupBy(F.xxhash64("key").alias("hash")).agg(F.count("*").alias("rows")).filter("rows > 1").select("hash"), "shared")
    rows = docs.filter(F.col(text_col) != "").select(F.md5(F.col(text_col).cast("binary")).alias("key"), F.col(text_col).alias("text"))
    of_several = F.xxhash64("key") == F.col("hash")
    copied = join_small(rows, shared, of_several, "left_semi").groupBy("key").agg(F.first("text").alias("text"))
    return join_small(rows, shared, of_several, "left_anti").select("text").unionByName(copied.select("text"))


def _units_behind(texts: DataFrame) -> DataFrame:
    """(anchor, units): how many units of (text) that may be instances stand behind each unit, or behind none."""
    units = texts.select(F.explode(F.array(_units(F.col("text")))).alias("unit"))
    units = units.select(F.explode(F.arrays_zip("unit", F.concat(F.array(F.lit(None).cast("string")), "unit").alias("left1"))).alias("x")).select("x.*")
    return units.filter(_can_be_instance(F.col("unit"))).groupBy(_word(F.col("left1")).alias("anchor")).agg(F.count("*").alias("units"))


def _of_place(rows: DataFrame, *columns: str) -> DataFrame:
    """``columns`` of units that may be instances, with their instance, how it begins, and their patterns."""
    own = F.struct(F.filter(F.array("left3", "left2", "left1"), lambda u: u.isNotNull()).alias("left"), F.col("behind").alias("right"), _bare(F.col("unit")).alias("value"))
    place = F.struct(_instance(own["value"]).alias("instance"), _start(own["value"]).alias("word"), _once(own, lambda x: _patterns(x["left"], x["right"], x["value"])).alias("patterns"))
    return rows.filter(_can_be_instance(F.col("unit"))).select(*columns, F.explode(F.array(place)).alias("x")).select(*columns, "x.*")


def find_places(docs: DataFrame, text_col: str, wanted: DataFrame, broadcast_rows: int) -> DataFrame:
    """(key, at, instance, word, pattern): where the patterns (pattern, anchor, cue) stand in the texts; ``at`` counts units, ``word`` is how the instance begins.

    Every unit is sought by its affix if it has one, and by the unit to its left; the patterns themselves are worked out
    in the places found.
    """
    each = _each_unit(_holding(docs, text_col, wanted.select("cue")), text_col)
    affix = F.when((F.length("unit") >= 8) & _bare(F.col("unit")).rlike(_RICH), _affix(_bare(F.col("unit"))))
    each = each.select("*", _word(F.col("left1")).alias("word"), affix.alias("affix"))
    each = each.select("*", F.explode(F.when(F.col("affix").isNull(), F.array("word")).otherwise(F.array("word", "affix"))).alias("anchor"))
    found = _of_place(_met(each, wanted.select("anchor").distinct(), "anchor", broadcast_rows), "key", "at", "anchor")
    hit = found.select("key", "at", "anchor", "instance", "word", F.explode("patterns").alias("x")).filter("x.anchor = anchor").select("key", "at", "instance", "word", "x.pattern")
    return _met(hit, wanted.select("pattern").distinct(), "pattern", broadcast_rows)


def places_of(docs: DataFrame, text_col: str, found: DataFrame, broadcast_rows: int) -> DataFrame:
    """(key, at, instance, patterns): all places in which the instances (instance, word) stand."""
    units = _met(_each_unit(_holding(docs, text_col, found.select("word")), text_col).withColumn("own", _instance(_bare(F.col("unit")))), found.select(F.col("instance").alias("own")), "own", broadcast_rows)
    return _of_place(units, "key", "at").drop("word").dropDuplicates(["key", "at"])


def locate(docs: DataFrame, text_col: str, places: DataFrame, broadcast_rows: int) -> DataFrame:
    """(key, spans): start, end and value of the units (key, at) in the texts; a text that stands in several rows is read in one."""
    wanted = stash(places.groupBy("key").agg(F.array_sort(F.collect_set("at")).alias("ats")), "units")
    rows = _met(docs.filter(F.col(text_col) != "").select(F.md5(F.col(text_col).cast("binary")).alias("key"), F.col(text_col).alias("text")), wanted, "key", broadcast_rows // 10)
    rows = rows.select("key", "ats", F.explode(F.array(F.regexp_extract_all("text", F.lit(rf"\s*+{_UNIT}"), F.lit(0)))).alias("pieces"))
    total = lambda c: F.aggregate(c, F.lit(0).cast("bigint"), lambda acc, x: acc + F.length(x))
    blocks = F.transform(F.sequence(F.lit(0), F.floor(F.size("pieces") / _BLOCK).cast("int")), lambda b: total(F.slice("pieces", b * _BLOCK + 1, F.lit(_BLOCK))))
    rows = rows.select("key", "ats", "pieces", F.explode(F.array(blocks)).alias("blocks"))

    def span(at: Column) -> Column:
        block = F.floor(at / _BLOCK).cast("int")
        before = F.aggregate(F.slice("blocks", F.lit(1), block), F.lit(0).cast("bigint"), lambda acc, x: acc + x) + total(F.slice("pieces", block * _BLOCK + 1, at - block * _BLOCK))
        piece = F.get("pieces", at)
        start = before + F.length(piece) - F.length(F.regexp_replace(_unit(piece), r"^[^\p{L}\p{N}+]+", ""))
        value = _bare(_unit(piece))
        return F.struct(start.alias("start"), (start + F.length(value)).alias("end"), F.lit(ADDED).alias("kind"), value.alias("value"))

    return rows.select("key", F.transform("ats", span).alias("added")).dropDuplicates(["key"])


def _supported(evidence: DataFrame, behind: DataFrame, how: Bootstrap, cue: float) -> DataFrame:
    """(pattern, anchor, cue, good) of the patterns with enough distinct good instances and a left unit that is a cue, by their places (key, at, instance, patterns)."""
    each = evidence.select("key", "at", "instance", F.explode("patterns").alias("x")).select("key", "at", "instance", "x.pattern", "x.anchor", "x.cue")
    cued = each.select("key", "at", "anchor").distinct().groupBy("anchor").agg(F.count("*").alias("cued"))
    cues = cued.join(behind, "anchor", "left").filter(F.col("cued") >= cue * F.coalesce("units", F.lit(0))).select("anchor")
    kinds = each.groupBy("pattern", "anchor", "cue", "instance").agg(F.count("*").alias("n")).groupBy("pattern", "anchor", "cue").agg(F.count("*").alias("kinds"), F.sum("n").alias("good"))
    return kinds.filter(F.col("kinds") >= how.support).join(cues, "anchor").select("pattern", "anchor", "cue", "good")


def bootstrap(instances: DataFrame, docs: DataFrame, text_col: str, how: Bootstrap) -> tuple[DataFrame, DataFrame] | None:
    """(places, (pattern, confidence)) of all patterns that were counted; None where no pattern has support."""
    seeded = instances.filter("seeds IS NOT NULL").dropDuplicates(["key"]).select("key", F.posexplode("seeds").alias("i", "s"))
    evidence = stash(seeded.select("key", (-F.col("i") - 1).alias("at"), "s.instance", "s.patterns"), "seeds")
    seeds = stash(evidence.select("instance").distinct(), "instances")
    behind = stash(_units_behind(_each_once(docs, text_col, instances)), "behind")
    cue = max(how.cue, how.lift * evidence.count() / max(1, behind.agg(F.sum("units")).first()[0] or 0))
    fresh, places, confidence = stash(_supported(evidence, behind, how, cue), "fresh"), None, None
    at_seeds, stood, sought = evidence, None, None
    counted = fresh.select("pattern").filter(F.lit(False))
    for _ in range(how.rounds):
        if fresh.isEmpty():
            break
        counted = counted.unionByName(fresh.select("pattern"))
        met = stash(find_places(docs, text_col, fresh, how.broadcast_rows).dropDuplicates(["key", "at", "pattern"]), "met")
        other = met.groupBy("pattern", "instance").agg(F.count("*").alias("n"))
        other = other.join(evidence.select("instance").distinct(), "instance", "left_anti").groupBy("pattern").agg(F.sum("n").alias("bad"))
        enough = F.col("good") >= how.confidence * (F.col("good") + F.coalesce("bad", F.lit(0)) + 1)
        open_ = stash(fresh.join(other, "pattern", "left").filter(enough).select("pattern"), "open")
        if open_.isEmpty():
            break
        more = stash(_met(met, open_, "pattern", how.broadcast_rows), "places")
        discard(met)
        places = more if places is None else places.unionByName(more)
        edges = places.groupBy("pattern", "instance").agg(F.count("*").alias("n")).join(seeds.withColumn("seed", F.lit(1.0)), "instance", "left")
        edges = stash(edges.select("pattern", "instance", "n", F.coalesce("seed", F.lit(0.0)).alias("seed")), "edges")
        good = edges.select("instance", F.col("seed").alias("good")).distinct()
        for _ in range(how.rounds):  # a few rows for each pattern left
            confidence = edges.join(good, "instance").groupBy("pattern").agg((F.sum(F.col("n") * F.col("good")) / (F.sum("n") + 1)).alias("confidence"))
            miss = F.sum(F.log(1 - F.when(F.col("confidence") >= how.confidence, F.least("confidence", F.lit(0.999999))).otherwise(0.0)))
            good = edges.join(confidence, "pattern").groupBy("instance").agg(F.when(F.max("seed") == 1, 1.0).otherwise(1 - F.exp(miss)).alias("good"))
        confidence = stash(confidence, "confidence")
        # What was found seeds patterns of its own, wherever it stands.
        found = good.filter(F.col("good") >= how.confidence).join(seeds, "instance", "left_anti").select("instance")
        found = stash(found.join(places.groupBy("instance").agg(F.min("word").alias("word")), "instance"), "found")
        if found.isEmpty():
            break
        # The texts are read only for what no round before has sought.
        new = found if sought is None else stash(found.join(sought, "instance", "left_anti"), "new")
        if not new.isEmpty():
            more = stash(places_of(docs, text_col, new, how.broadcast_rows), "stood")
            stood = more if stood is None else stood.unionByName(more)
            sought = new.select("instance") if sought is None else sought.unionByName(new.select("instance"))
        evidence = stash(stood.join(found.select("instance"), "instance", "left_semi").select(*at_seeds.columns).unionByName(at_seeds), "evidence")
        fresh = stash(_supported(evidence, behind, how, cue).join(counted, "pattern", "left_anti"), "fresh")
    return None if places is None else (places, confidence)


def find_personal_data(docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", how: Bootstrap = Bootstrap()) -> DataFrame:
    """Every document with its spans: (doc_id, base, added), arrays of (start, end, kind, value)."""
    instances = find_instances(docs, id_col, text_col)
    got = bootstrap(instances, docs, text_col, how)
    span = lambda start, end, kind, value: F.struct(start.alias("start"), end.alias("end"), kind.alias("kind"), value.alias("value"))
    base = F.transform("base", lambda s: span(s["start"], s["end"], s["kind"], s["value"]))
    none = F.array().cast("array<struct<start:bigint,end:bigint,kind:string,value:string>>")
    if got is None:
        return instances.select("doc_id", base.alias("base"), none.alias("added"))
    places, confidence = got
    sure = places.join(confidence.filter(F.col("confidence") >= how.confidence), "pattern")
    added = locate(docs, text_col, sure, how.broadcast_rows)
    joined = join_small(instances, stash(added.withColumnRenamed("key", "_key"), "added"), F.col("key") == F.col("_key"), "left")
    apart = F.filter(F.coalesce("added", none), lambda s: ~F.exists("base", lambda b: (b["start"] < s["end"]) & (s["start"] < b["end"])))
    return joined.select("doc_id", base.alias("base"), apart.alias("added"))


def span_list(spans: Column) -> Column:
    """``kind:start:end`` of spans in order, joined by commas."""
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def by_place(spans: Column) -> Column:
    """Spans by start, then kind in the fixed order."""
    order = lambda s: F.array_position(F.array(*map(F.lit, (*KINDS, ADDED))), s["kind"])
    keyed = F.array_sort(F.transform(spans, lambda s: F.struct(s["start"].alias("start"), order(s).alias("order"), s["end"].alias("end"), s["kind"].alias("kind"))))
    return F.transform(keyed, lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))


def redact(docs: DataFrame, *, text_col: str = "text", n_chars_col: str = "n_chars", how: Bootstrap = Bootstrap()) -> DataFrame:
    """``docs`` with every span replaced by its kind in angle brackets; overlapping spans become one, named by the first.

    Spans depend on the text alone, so they are found once and met by the text's hash. A length column is kept true.
    """
    key = F.md5(F.col(text_col).cast("binary"))
    found = find_personal_data(docs.select(key.alias("key"), F.col(text_col)), id_col="key", text_col=text_col, how=how)
    spans = found.select(F.col("doc_id").alias("_pii_key"), by_place(F.concat("base", "added")).alias("_pii_spans")).filter(F.size("_pii_spans") > 0).dropDuplicates(["_pii_key"])
    spans = stash(spans, "spans")
    start = F.struct(F.lit(0).cast("bigint").alias("at"), F.lit("").alias("out"))

    def step(acc: Column, s: Column) -> Column:
        gap = F.substr(F.col(text_col), (acc["at"] + 1).cast("int"), (s["start"] - acc["at"]).cast("int"))
        out = F.when(s["start"] >= acc["at"], F.concat(acc["out"], gap, F.lit("<"), s["kind"], F.lit(">"))).otherwise(acc["out"])
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), out.alias("out"))

    def rest(acc: Column) -> Column:
        return F.concat(acc["out"], F.substr(F.col(text_col), (acc["at"] + 1).cast("int")))

    joined = join_small(docs, spans, key == F.col("_pii_key"), "left")
    text = F.when(F.col("_pii_spans").isNull(), F.col(text_col)).otherwise(F.aggregate("_pii_spans", start, step, rest))
    clean = joined.select(*[text.alias(c) if c == text_col else F.col(c) for c in docs.columns])
    if n_chars_col in docs.columns:
        clean = clean.withColumn(n_chars_col, F.when(F.col(n_chars_col).isNotNull(), F.length(text_col)).cast(dict(docs.dtypes)[n_chars_col]))
    return clean
