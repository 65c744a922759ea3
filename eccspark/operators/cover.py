"""Set cover: signatures of nodes, exact greedy, fixed-size and parallel forms, cover by sampling."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.runtime import cut
from .bfs import WORD, Reach
from .graph import Graph

#: Distinct signatures times words that the driver takes on; more run as distributed rounds.
DRIVER_WORDS = 4_000_000


def source_eccentricities(reach: Reach) -> list[int]:
    """Of every source by number: the last level at which it reaches anything.  Rows by word and level come here."""
    out = [0] * len(reach.sources)
    for r in reach.rows.groupBy("word", "level").agg(F.bit_or("mask").alias("m")).collect():
        for b in range(WORD):
            if r["m"] >> b & 1:
                s = r["word"] * WORD + b
                out[s] = max(out[s], r["level"])
    return out


def signatures(reach: Reach, delta: float = 0.0) -> DataFrame:
    """id, sig (array of words): the sources whose eccentricity the node realises, within a factor 1 + delta.

    Nodes that realise none have no row; a source drawn twice counts under its first number.
    """
    ecc = source_eccentricities(reach)
    first: dict[int, int] = {}
    for s, src in enumerate(reach.sources):
        first.setdefault(src, s)
    masks: dict[tuple[int, int], int] = {}
    for s in first.values():
        for level in range(max(ecc) + 1 if ecc else 0):
            if level <= ecc[s] <= (1 + delta) * level + 1e-9:
                masks[s // WORD, level] = masks.get((s // WORD, level), 0) | 1 << s % WORD
    spark = reach.rows.sparkSession
    realised = F.broadcast(spark.createDataFrame([(w, v, m) for (w, v), m in masks.items()] or [(0, -1, 0)], "word int, level int, realised long"))
    rows = reach.rows.join(realised, ["word", "level"]).select("id", "word", F.col("mask").bitwiseAND(F.col("realised")).alias("sig")).where("sig <> 0")
    words = [F.coalesce(F.bit_or(F.when(F.col("word") == w, F.col("sig"))), F.lit(0).cast("long")) for w in range(reach.words)]
    return rows.groupBy("id").agg(F.array(*words).alias("sig"))


def signature_groups(sigs: DataFrame, keep: int = 1) -> DataFrame:
    """sig, nodes (count), ids (the ``keep`` smallest ids): nodes of one pattern are exchangeable for a cover."""
    if keep == 1:
        return sigs.groupBy("sig").agg(F.count(F.lit(1)).alias("nodes"), F.array(F.min("id")).alias("ids"))
    # A pattern's nodes are thinned within 64 parts before they meet.
    part = F.pmod(F.xxhash64("id"), F.lit(64))
    for keys in (["sig", "part"], ["sig"]):
        rows = (sigs.withColumn("part", part) if "part" in keys else sigs).withColumn("rank", F.row_number().over(Window.partitionBy(*keys).orderBy("id")))
        counts = sigs.groupBy("sig").agg(F.count(F.lit(1)).alias("nodes")) if "part" in keys else counts  # noqa: F821
        sigs = rows.where(F.col("rank") <= keep).select("id", "sig")
    return sigs.groupBy("sig").agg(F.array_sort(F.collect_list("id")).alias("ids")).join(counts, "sig").select("sig", "nodes", "ids")


def _gain(unc: list[int]) -> Column:
    terms = [F.bit_count(F.get("sig", F.lit(w)).bitwiseAND(F.lit(m))) for w, m in enumerate(unc)]
    return sum(terms[1:], terms[0])


def _union_of(groups: DataFrame, words: int) -> list[int]:
    row = groups.agg(*[F.bit_or(F.get("sig", F.lit(w))).alias(f"w{w}") for w in range(words)]).first()
    return [row[w] or 0 for w in range(words)]


def greedy(groups: DataFrame, words: int, driver_words: int = DRIVER_WORDS) -> list[tuple[int, int]]:
    """(id, gain) in order of picking: most newly covered first, then the smallest id, until all is covered."""
    groups = cut(groups)
    if groups.count() * max(words, 1) <= driver_words:
        sets = [(r["ids"][0], tuple(r["sig"])) for r in groups.toLocalIterator()]
        return _greedy_local(sets, words)
    unc, picks = _union_of(groups, words), []
    while any(unc):
        best = groups.select(_gain(unc).alias("gain"), F.get("ids", F.lit(0)).alias("id"), "sig").orderBy(F.desc("gain"), "id").first()
        picks.append((best["id"], best["gain"]))
        unc = [u & ~s for u, s in zip(unc, best["sig"], strict=True)]
    return picks


def _greedy_local(sets: list[tuple[int, tuple[int, ...]]], words: int) -> list[tuple[int, int]]:
    unc = [0] * words
    for _, sig in sets:
        unc = [u | s for u, s in zip(unc, sig, strict=True)]
    picks = []
    while any(unc):
        gain, least = max((sum((s & u).bit_count() for s, u in zip(sig, unc, strict=True)), -i) for i, sig in sets)
        sig = next(sig for i, sig in sets if i == -least)
        picks.append((-least, gain))
        unc = [u & ~s for u, s in zip(unc, sig, strict=True)]
    return picks


def greedy_full(groups: DataFrame, words: int, k: int, driver_words: int = DRIVER_WORDS) -> list[int]:
    """k picks at most: after each complete cover the greedy starts again on all elements among the nodes not yet used.

    Patterns come to the driver with up to k ids each, if these and their words are within ``driver_words``; beyond, each pick is a round
    over the table.
    """
    groups = cut(groups)
    held = groups.agg(F.sum(F.lit(words) + F.size("ids"))).first()[0] or 0
    if held > driver_words:
        return _greedy_full_rounds(groups, words, k)
    rows = [(list(r["ids"]), tuple(r["sig"])) for r in groups.toLocalIterator()]
    picks: list[int] = []
    while len(picks) < k:
        left = [(ids[0], sig) for ids, sig in rows if ids]
        once = _greedy_local(left, words)
        if not once:
            break
        for i, _ in once[: k - len(picks)]:
            picks.append(i)
            next(ids for ids, _ in rows if ids and ids[0] == i).pop(0)
    return picks


def _greedy_full_rounds(groups: DataFrame, words: int, k: int) -> list[int]:
    """greedy_full with one round over the patterns a pick; the driver holds the picks alone."""
    picks: list[int] = []
    unc: list[int] = []
    while len(picks) < k:
        # A pattern's next id is the first that is not yet taken; ids are sorted.
        free = groups.select("sig", F.filter("ids", lambda i: ~i.isin(picks)).alias("ids")) if picks else groups.select("sig", "ids")
        free = free.where(F.size("ids") > 0)
        if not any(unc):
            unc = _union_of(free, words)
            if not any(unc):
                break
        best = free.select(_gain(unc).alias("gain"), F.get("ids", F.lit(0)).alias("id"), "sig").orderBy(F.desc("gain"), "id").first()
        if best is None or best["gain"] == 0:
            unc = []
            continue
        picks.append(best["id"])
        unc = [u & ~s for u, s in zip(unc, best["sig"], strict=True)]
    return picks


def greedy_set_cover(incidence: DataFrame, elem: str, of: str) -> DataFrame:
    """pick_no, set_id, gain, covered_total for any two-column table; ties by set id.  One round a pick; the uncovered
    rows shrink with each."""
    left, total = cut(incidence.select(F.col(elem).alias("elem"), F.col(of).alias("set_id")).where("elem is not null and set_id is not null").distinct()), 0
    picks = []
    while True:
        best = left.groupBy("set_id").agg(F.count(F.lit(1)).alias("gain")).orderBy(F.desc("gain"), "set_id").first()
        if best is None:
            break
        total += best["gain"]
        picks.append((len(picks) + 1, best["set_id"], best["gain"], total))
        gone = left.where(F.col("set_id") == F.lit(best["set_id"])).select("elem")
        left = cut(left.join(gone, "elem", "left_anti"))
    kind = incidence.schema[of].dataType.simpleString()
    return incidence.sparkSession.createDataFrame(picks, f"pick_no int, set_id {kind}, gain long, covered_total long")


def parallel_set_cover(incidence: DataFrame, elem: str, of: str, step: float = 0.5) -> DataFrame:
    """set_id, bucket: covers in a number of rounds logarithmic in the largest gain.

    Sets whose gain lies in the top bucket (within a factor 1 + step) are candidates together.  Each uncovered element votes for its
    candidate of least hash; a candidate that keeps at least 1 / (1 + step) of its gain is taken, or at least the best one.
    """
    left = cut(incidence.select(F.col(elem).alias("elem"), F.col(of).alias("set_id")).where("elem is not null and set_id is not null").distinct())
    taken = []
    rounds = 0
    while True:
        gains = left.groupBy("set_id").agg(F.count(F.lit(1)).alias("gain"))
        top = gains.agg(F.max("gain")).first()[0]
        if top is None:
            break
        cand = cut(gains.where(F.col("gain") * F.lit(1 + step) >= F.lit(top)))
        rank = F.xxhash64("set_id", F.lit(rounds))
        votes = left.join(cand, "set_id").groupBy("elem").agg(F.min_by("set_id", F.struct(rank, F.col("set_id"))).alias("set_id"))
        won = votes.groupBy("set_id").agg(F.count(F.lit(1)).alias("won")).join(cand, "set_id")
        good = cut(won.where((F.col("won") * F.lit(1 + step) >= F.col("gain"))).select("set_id"))
        if good.isEmpty():
            good = cut(won.orderBy(F.desc("won"), "set_id").limit(1).select("set_id"))
        taken.append(good.withColumn("bucket", F.lit(rounds)))
        left = cut(left.join(left.join(F.broadcast(good), "set_id", "left_semi").select("elem").distinct(), "elem", "left_anti"))
        rounds += 1
    if not taken:
        return incidence.select(F.col(of).alias("set_id"), F.lit(0).alias("bucket")).limit(0)
    out = taken[0]
    for t in taken[1:]:
        out = out.union(t)
    return out


def set_sampling(incidence: DataFrame, of: str, q: int, seed: int | str = 7) -> DataFrame:
    """set_id: q sets in order of md5 of 'seed:set', whatever they hold."""
    return incidence.select(F.col(of).alias("set_id")).where("set_id is not null").distinct().orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col("set_id").cast("string"))), "set_id").limit(q)


def element_sampling(incidence: DataFrame, elem: str, k: int, seed: int | str = 7) -> DataFrame:
    """The incidence rows of k elements in order of md5 of 'seed:element'."""
    chosen = incidence.select(elem).where(F.col(elem).isNotNull()).distinct().orderBy(F.md5(F.concat(F.lit(f"{seed}:"), F.col(elem).cast("string"))), elem).limit(k)
    return incidence.join(F.broadcast(chosen), elem, "left_semi")


def stream_cover(incidence: DataFrame, elem: str, of: str, q: int, k: int, seed: int | str = 7) -> DataFrame:
    """set_id: q sampled sets and the greedy cover of k sampled elements, each once."""
    cover = greedy_set_cover(element_sampling(incidence, elem, k, seed), elem, of)
    return set_sampling(incidence, of, q, seed).union(cover.select("set_id")).distinct()


def uncovered(sigs_all: DataFrame, chosen: list[int], g: Graph) -> float:
    """Share of nodes whose eccentricity no chosen node realises: sigs_all has (id, elem) for every realised pair."""
    spark = g.nodes.sparkSession
    picked = F.broadcast(spark.createDataFrame([(c,) for c in chosen], "id long"))
    met = sigs_all.join(picked, "id", "left_semi").select("elem").distinct().count()
    return (g.n - met) / g.n
