"""Uncertain texts: a certain backbone and a sparse overlay of positions with several letters.

uncertain_text: doc_id long, base string, overlay array<struct<pos int, alts array<struct<ch string, p double>>>>, n int
symbol_long:    doc_id long, pos int, ch string, p double
Everything here is built-in functions on one row; nothing is shuffled unless a function says so.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.alphabet import Alphabet, project

PRIME = 1_000_003
OVERLAY = "array<struct<pos:int,alts:array<struct<ch:string,p:double>>>>"


def certain(df: DataFrame, alphabet: Alphabet, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, base) of the projected texts."""
    return df.select(F.col(key).cast("long").alias("doc_id"), project(F.coalesce(F.col(text), F.lit("")), alphabet).alias("base"))


def position_hash(doc: Column, pos: Column, seed: int) -> Column:
    """Cube of a linear form modulo a prime: the same in any engine with 64-bit integers, and not evenly spaced."""
    x = (doc * 7919 + pos.cast("long") * 104729 + seed) % PRIME
    return ((x * x) % PRIME) * x % PRIME


def letters_at(base: Column) -> Column:
    return F.split(base, "")


def _let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def _overlay(alphabet: Alphabet, chosen, *, alpha_max: int = 2, seed: int = 17) -> Column:
    """Overlay of (doc_id, base) at the positions that chosen(position) names; weights 1/2 1/2, 3/4 1/4, and with three
    letters 1/2 1/4 1/4."""
    if alpha_max not in (2, 3):
        raise ValueError("alpha_max must be 2 or 3")
    size, letters = len(alphabet.letters), alphabet.letters

    def uncertain(ch: Column, i: Column, z: Column) -> Column:
        u = F.floor(z / 100).cast("long")
        other = lambda s: F.substring(F.lit(letters), ((F.instr(F.lit(letters), ch) - 1 + s) % size + 1).cast("int"), F.lit(1))
        alt = lambda c, p: F.struct(c.alias("ch"), F.lit(p).alias("p"))
        shift = (1 + u % (size - 1)).cast("int")
        kind = (F.floor(u / (size - 1)) % alpha_max).cast("int")
        two = F.when(kind == 0, F.array(alt(ch, 0.5), alt(other(shift), 0.5)))
        if alpha_max == 3 and size > 2:
            two = two.when(kind == 2, F.array(alt(ch, 0.5), alt(other(shift), 0.25), alt(other(shift % (size - 1) + 1), 0.25)))
        return F.struct(i.cast("int").alias("pos"), two.otherwise(F.array(alt(ch, 0.75), alt(other(shift), 0.25))).alias("alts"))

    def overlay(ch: Column) -> Column:
        loose = F.filter(F.sequence(F.lit(0), F.length("base") - 1), chosen)
        return F.transform(loose, lambda i: uncertain(F.get(ch, i), i, position_hash(F.col("doc_id"), i, seed)))

    return F.when(F.length("base") == 0, F.array().cast(OVERLAY)).otherwise(_let(letters_at(F.col("base")), overlay)).cast(OVERLAY)


def inject(df: DataFrame, alphabet: Alphabet, *, theta: float = 0.16, alpha_max: int = 2, seed: int = 17) -> DataFrame:
    """Make a share theta of the positions of (doc_id, base) uncertain."""
    chosen = lambda i: position_hash(F.col("doc_id"), i, seed) % 100 < round(100 * theta)
    return df.select("doc_id", "base", _overlay(alphabet, chosen, alpha_max=alpha_max, seed=seed).alias("overlay"), F.length("base").alias("n"))


def to_long(u: DataFrame) -> DataFrame:
    """One row for each letter that a position can take: the stretches between overlay positions, then the overlay."""
    at = lambda j: F.coalesce(F.get("overlay", j)["pos"], F.when(j < 0, F.lit(-1)).otherwise(F.col("n")))
    sure = lambda ch: F.flatten(F.transform(F.sequence(F.lit(0), F.size("overlay")), lambda j: F.transform(F.slice(ch, at(j - 1) + 2, at(j) - at(j - 1) - 1), lambda c, t: F.struct((at(j - 1) + 1 + t).alias("pos"), c.alias("ch"), F.lit(1.0).alias("p")))))
    loose = F.flatten(F.transform("overlay", lambda o: F.transform(o["alts"], lambda a: F.struct(o["pos"].alias("pos"), a["ch"].alias("ch"), a["p"].alias("p")))))
    return u.select("doc_id", F.explode(F.concat(_let(letters_at(F.col("base")), sure), loose)).alias("s")).select("doc_id", "s.pos", "s.ch", "s.p")


def from_long(symbols: DataFrame) -> DataFrame:
    """Back to one row a text; the likeliest letter (the first of equals) is the backbone. One shuffle by text."""
    by_pos = symbols.groupBy("doc_id", "pos").agg(F.sort_array(F.collect_list(F.struct((-F.col("p")).alias("q"), "ch", "p"))).alias("a"))
    rows = by_pos.select("doc_id", F.struct("pos", F.transform("a", lambda x: F.struct(x["ch"].alias("ch"), x["p"].alias("p"))).alias("alts")).alias("o"))
    texts = rows.groupBy("doc_id").agg(F.sort_array(F.collect_list("o")).alias("all"))
    return texts.select("doc_id", F.array_join(F.transform("all", lambda o: o["alts"][0]["ch"]), "").alias("base"), F.filter("all", lambda o: F.size(o["alts"]) > 1).cast(OVERLAY).alias("overlay"), F.size("all").alias("n"))


def from_ambiguity_codes(df: DataFrame, table: dict[str, str]) -> DataFrame:
    """(doc_id, text) with letters such as R for A or G: a position with such a letter takes its letters with equal chance."""
    pick = F.create_map(*(F.lit(x) for k, v in table.items() for x in (k, v)))
    spelled = lambda c: F.coalesce(F.get(F.split(F.element_at(pick, c), ""), F.lit(0)), c)
    alts = lambda c: F.transform(F.filter(F.split(F.element_at(pick, c), ""), lambda x: x != ""), lambda x: F.struct(x.alias("ch"), (F.lit(1.0) / F.length(F.element_at(pick, c))).alias("p")))
    loose = lambda ch: F.filter(F.transform(ch, lambda c, i: F.struct(i.alias("pos"), F.when(c.isin(*table), alts(c)).alias("alts"))), lambda o: o["alts"].isNotNull())
    rows = df.select("doc_id", F.filter(letters_at(F.col("text")), lambda c: c != "").alias("ch"))
    return rows.select("doc_id", F.array_join(F.transform("ch", spelled), "").alias("base"), loose(F.col("ch")).cast(OVERLAY).alias("overlay"), F.size("ch").alias("n"))


SCALE = 10_000


def retune(u: DataFrame, theta: float, alphabet: Alphabet, *, current: float | None = None, seed: int = 29) -> DataFrame:
    """The given texts with another share of uncertain positions. Lowering turns random uncertain positions into their mode,
    raising makes random certain ones uncertain; all others stay as they are. current: the share they have, counted where
    it is not given."""
    if current is None:
        row = u.agg(F.sum(F.size("overlay")).alias("u"), F.sum("n").alias("n")).first()
        current = (row.u or 0) / row.n if row.n else 0.0
    chance = lambda pos: position_hash(F.col("doc_id"), pos, seed) % SCALE
    if theta <= current:
        keep = int(SCALE * theta / current) if current else 0
        return u.withColumn("overlay", F.filter("overlay", lambda o: chance(o["pos"]) < keep))
    more = int(SCALE * (theta - current) / (1 - current))
    fresh = u.withColumn("__new", _overlay(alphabet, lambda i: chance(i) < more, seed=seed))
    old = F.transform("overlay", lambda o: o["pos"])
    return fresh.withColumn("overlay", _let(old, lambda p: F.array_sort(F.concat("overlay", F.filter("__new", lambda o: ~F.array_contains(p, o["pos"])))))).drop("__new")


def extend(u: DataFrame, alphabet: Alphabet, factor: int, *, seed: int = 17) -> DataFrame:
    """factor times the texts: the text itself, and copies in which every position is drawn from the positions of the text,
    with its letter and its distribution; certain and uncertain characters so follow the text's own distributions. Narrow."""
    copies = u.select("doc_id", "base", "overlay", "n", F.explode(F.sequence(F.lit(0), F.lit(factor - 1))).alias("c"))
    own = (F.col("doc_id") * factor + F.col("c")).alias("doc_id")
    named = copies.select(own, "base", "overlay", "n", "c")
    # each position's alternatives, null where it is certain
    gap = lambda o, i: o["pos"] - F.coalesce(F.get("overlay", i - 1)["pos"], F.lit(-1)) - 1
    none = F.lit(None).cast("array<struct<ch:string,p:double>>")
    dense = F.concat(F.flatten(F.transform("overlay", lambda o, i: F.concat(F.array_repeat(none, gap(o, i).cast("int")), F.array(o["alts"])))), F.array_repeat(none, (F.col("n") - F.coalesce(F.element_at("overlay", F.size("overlay"))["pos"] + 1, F.lit(0))).cast("int")))
    dense = F.when(F.size("overlay") == 0, F.array_repeat(none, F.col("n").cast("int"))).otherwise(dense)
    at = F.transform(F.sequence(F.lit(0), F.col("n") - 1), lambda j: drawn_place(F.col("doc_id"), j, F.col("n"), seed))
    drawn = named.where("c > 0 AND n > 0").select("doc_id", "base", "n", dense.alias("d"), at.alias("at"))
    letters = _let(letters_at(F.col("base")), lambda ch: F.array_join(F.transform("at", lambda i: F.get(ch, i)), ""))
    loose = F.filter(F.transform("at", lambda i, j: F.struct(j.cast("int").alias("pos"), F.get("d", i).alias("alts"))), lambda o: o["alts"].isNotNull())
    made = drawn.select("doc_id", letters.alias("base"), loose.cast(OVERLAY).alias("overlay"), "n")
    return named.where("c = 0 OR n = 0").select("doc_id", "base", "overlay", "n").unionByName(made)


def drawn_place(doc: Column, pos: Column, n: Column, seed: int) -> Column:
    return (position_hash(doc, pos, seed) % n).cast("int")


def validate(u: DataFrame) -> DataFrame:
    """(doc_id, pos, problem) of positions that are no distribution with at least two letters, the mode in the backbone."""
    rows = u.select("doc_id", "base", "n", F.explode("overlay").alias("o"))
    mass = F.aggregate("o.alts", F.lit(0.0), lambda a, x: a + x["p"])
    top = F.array_max(F.transform("o.alts", lambda x: x["p"]))
    here = F.filter("o.alts", lambda x: x["ch"] == F.substring(F.col("base"), F.col("o.pos") + 1, F.lit(1)))
    problem = F.when(F.abs(mass - 1) > 1e-9, "mass").when(F.size("o.alts") < 2, "single").when(F.exists("o.alts", lambda x: x["p"] <= 0), "chance").when((F.col("o.pos") < 0) | (F.col("o.pos") >= F.col("n")), "position").when(F.coalesce(here[0]["p"], F.lit(0.0)) < top, "mode")
    return rows.select("doc_id", F.col("o.pos").alias("pos"), problem.alias("problem")).where("problem IS NOT NULL")


def to_string_level(u: DataFrame, *, max_worlds: int = 4096) -> DataFrame:
    """(doc_id, world, p): all worlds of short texts; a text with more than max_worlds of them raises."""
    count = F.aggregate("overlay", F.lit(1.0), lambda a, o: a * F.size(o["alts"]))
    checked = u.where(F.when(count > max_worlds, F.raise_error(F.lit("a text has too many possible worlds"))).otherwise(F.lit(True)))
    start = F.array(F.struct(F.lit("").alias("w"), F.lit(0).alias("at"), F.lit(1.0).alias("p")))
    kind = "array<struct<w:string,at:int,p:double>>"

    def grow(a: Column, o: Column) -> Column:
        more = lambda x: F.transform(o["alts"], lambda y: F.struct(F.concat(x["w"], F.substring(F.col("base"), x["at"] + 1, o["pos"] - x["at"]), y["ch"]).alias("w"), (o["pos"] + 1).alias("at"), (x["p"] * y["p"]).alias("p")))
        return F.flatten(F.transform(a, more)).cast(kind)

    worlds = F.aggregate("overlay", start.cast(kind), grow)
    return checked.select("doc_id", "base", F.explode(worlds).alias("x")).select("doc_id", F.concat("x.w", F.substring(F.col("base"), F.col("x.at") + 1, F.length("base"))).alias("world"), F.col("x.p").alias("p"))


def profile(u: DataFrame) -> DataFrame:
    """n, uncertain positions, letters in them, theta and alpha of each text and, with a null doc_id, of all."""
    alts = F.aggregate("overlay", F.lit(0), lambda a, o: a + F.size(o["alts"]))
    rows = u.select("doc_id", F.col("n").cast("long").alias("n"), F.size("overlay").cast("long").alias("u"), alts.cast("long").alias("a"))
    sums = rows.rollup("doc_id").agg(F.sum("n").alias("n"), F.sum("u").alias("u"), F.sum("a").alias("a"))
    share = lambda x, y: F.when(F.col(y) > 0, F.round(F.col(x) / F.col(y), 9)).otherwise(F.lit(0.0))
    return sums.select("doc_id", "n", "u", "a", share("u", "n").alias("theta"), share("a", "u").alias("alpha"))


def hotspots(u: DataFrame, width: int) -> DataFrame:
    """(doc_id, start, u): windows of a width with more than twice their text's share of uncertain positions, counted along the text."""
    marks = F.transform("overlay", lambda o: o["pos"])
    rows = u.where(F.col("n") >= width).select("doc_id", "n", F.size("overlay").alias("all"), F.explode(marks).alias("pos"))
    inside = Window.partitionBy("doc_id").orderBy("pos").rangeBetween(0, width - 1)
    counted = rows.withColumn("u", F.count(F.lit(1)).over(inside))
    return counted.where((F.col("pos") + width <= F.col("n")) & (F.col("u") * F.col("n") > 2 * width * F.col("all"))).select("doc_id", F.col("pos").alias("start"), F.col("u").alias("u"))
