"""Functions for SQL users: Arrow UDFs, a grouped aggregate and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..kernels import automaton, dp, perturb, sigdp, worlds
from .alphabet import ALPHABETS


#: Strings that grow their worlds together, and how many worlds each of them may have.
TOGETHER, MOST_WORLDS = 4096, 1 << 12


@F.pandas_udf(T.IntegerType())
def prefix_distance(p: pd.Series, x: pd.Series) -> pd.Series:
    return pd.Series([None if a is None or b is None else dp.prefix_distance(a, b)[0] for a, b in zip(p, x, strict=True)], dtype="Int32")


@F.pandas_udf(T.IntegerType())
def signature_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    """Of strings of code digits; 0 matches any code."""
    return pd.Series([None if x is None or y is None else sigdp.distance(list(map(int, x)), list(map(int, y))) for x, y in zip(a, b, strict=True)], dtype="Int32")


@F.pandas_udf(T.DoubleType())
def at_least(p: pd.Series, s: pd.Series) -> pd.Series:
    return pd.Series([perturb.at_least(np.asarray(a, float), int(n)) for a, n in zip(p, s, strict=True)])


@F.pandas_udf(T.DoubleType())
def at_least_two(p: pd.Series) -> float:
    """Grouped: chance that two or more of a group's independent events happen."""
    return perturb.at_least(p.to_numpy(float), 2)


def _dist(base: str, overlay, letters: str) -> np.ndarray:
    out = np.zeros((1, len(base), len(letters)))
    for j, c in enumerate(base):
        if c in letters:
            out[0, j, letters.index(c)] = 1
    for o in overlay:
        out[0, o["pos"]] = 0
        for a in o["alts"]:
            out[0, o["pos"], letters.index(a["ch"])] = a["p"]
    return out


@F.pandas_udf(T.DoubleType())
def kt_prob(alphabet: pd.Series, p: pd.Series, base: pd.Series, overlay: pd.Series, k: pd.Series) -> pd.Series:
    """Chance that the whole uncertain string lies within k edits of p."""
    out, alike = np.zeros(len(p)), {}
    for i, (a, q, b, n) in enumerate(zip(alphabet, p, base, k, strict=True)):
        alike.setdefault((a, q, int(n), len(b)), []).append(i)
    # strings of one length grow their worlds together; those with too many go through the pattern's automaton
    for (a, q, n, _), rows in alike.items():
        own = ALPHABETS[a]
        codes = own.codes(q)
        for at in range(0, len(rows), TOGETHER):
            part = np.array(rows[at : at + TOGETHER])
            dist = np.concatenate([_dist(base.iloc[i], overlay.iloc[i], own.letters) for i in part])
            few = worlds.count(dist) <= MOST_WORLDS
            out[part[few]] = worlds.near(np.array(codes, np.int64), n, dist[few])[:, -1]
            for i in np.flatnonzero(~few):
                out[part[i]] = automaton.match_probability(automaton.build(codes, n, len(own.letters)), dist[i : i + 1], n)[0, -1]
    return pd.Series(out)


@F.pandas_udf(T.DoubleType())
def eed(alphabet: pd.Series, p: pd.Series, base: pd.Series, overlay: pd.Series) -> pd.Series:
    """Expected distance of p and the whole uncertain string."""
    out = []
    for a, q, b, o in zip(alphabet, p, base, overlay, strict=True):
        own, cap = ALPHABETS[a], max(len(q), len(b))
        spread = automaton.prefix_distribution(automaton.build(own.codes(q), cap, len(own.letters)), _dist(b, o, own.letters), cap)[0, -1]
        out.append(float(spread @ np.arange(cap + 1)))
    return pd.Series(out, dtype=float)


@F.udtf(returnType="i int, j int, d int")
class DpCells:
    def eval(self, p: str, x: str):
        for i, row in enumerate(dp.table(p, x).tolist()):
            for j, d in enumerate(row):
                yield i, j, d


@F.udtf(returnType="pos int, gram string")
class Grams:
    def eval(self, text: str, q: int):
        for i in range(len(text or "") - q + 1):
            yield i, text[i : i + q]


@F.udtf(returnType="world string, p double")
class PossibleWorlds:
    def eval(self, base: str, overlay: list):
        worlds = [("", 1.0)]
        alts = {o["pos"]: [(a["ch"], a["p"]) for a in o["alts"]] for o in overlay}
        for j, c in enumerate(base):
            worlds = [(w + a, q * p) for w, q in worlds for a, p in alts.get(j, [(c, 1.0)])]
        yield from worlds


def register(spark: SparkSession) -> None:
    for name, f in (("prefix_distance", prefix_distance), ("signature_distance", signature_distance), ("at_least", at_least), ("at_least_two", at_least_two), ("kt_prob", kt_prob), ("eed", eed)):
        spark.udf.register(name, f)
    for name, t in (("dp_cells", DpCells), ("grams", Grams), ("possible_worlds", PossibleWorlds)):
        spark.udtf.register(name, t)
