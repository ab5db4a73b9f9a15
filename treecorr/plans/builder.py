"""The offline build: leaf index, size-1 scores, pruning, then one plan for all patterns of each size."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from treecorr.functions.patterns import Pattern, grow, parse_pattern, pattern_of, seed
from treecorr.functions.store import co_partitioned, materialize
from treecorr.operators import correlation, joins, leafindex, products

AFFINITY = "pattern string, size int, score double, score_kind string"
#: Bytes of a value up to which it is its own key; longer ones have that of their digest, one byte longer.
OWN_KEY = 64
#: Pairs of words beyond which words are bounded before pairs are formed, which takes a few passes more.
PAIR_ROWS = 5_000_000


def candidate_patterns(leaves: DataFrame, repeated: set[str], max_size: int) -> dict[int, list[Pattern]]:
    """Structural candidates by size, before any is known to have instances."""
    paths = {r["path"] for r in leafindex.root_paths(leaves).select("path").collect()}  # the dictionary of paths is schema-sized
    by_size = {2: seed(paths, repeated)} if max_size > 1 else {}
    for n in range(3, max_size + 1):
        by_size[n] = grow(by_size[n - 1], by_size[2])
    return {n: sorted(v, key=lambda p: (p.paths, p.levels)) for n, v in by_size.items()}


def repeated_prefixes(leaves: DataFrame) -> set[str]:
    """Prefixes of paths of which one parent has more than one."""
    steps = F.transform(F.sequence(F.lit(2), F.size("dewey")), lambda n: F.struct(F.slice("dewey", 1, n - 1).alias("parent"), F.slice("dewey", 1, n).alias("own"), F.array_join(F.slice(F.split("path", "/"), 1, n), "/").alias("prefix")))
    each = leaves.select(F.explode(steps).alias("x")).select("x.*").filter("size(own) > 2").distinct()
    return {r["prefix"] for r in each.groupBy("prefix", "parent").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("prefix").distinct().collect()}


def _in_order(patterns: set[Pattern]) -> list[Pattern]:
    return sorted(patterns, key=lambda p: (p.paths, p.levels))


def words_of(leaves: DataFrame, stopwords: list[str] | None = None) -> tuple[DataFrame, DataFrame]:
    """The stored leaf index and its (path, term, freq), which do not depend on the threshold."""
    index = materialize(leafindex.leaf_index(leaves, stopwords=stopwords))
    return index, materialize(leafindex.path_terms(index))


def value_key(value: Column) -> Column:
    """A short key for each value, without regard to case.  Ids of whole texts would be dealt out by samples of them in the driver."""
    low = F.lower(value)
    return F.when(F.octet_length(low) <= OWN_KEY, low).otherwise(F.concat(F.lit("#"), F.sha2(low, 256)))


def prepare(leaves: DataFrame, eps: float = 0.01, unit: str = "instance_term", measure: str = "presence", stopwords: list[str] | None = None, upper: bool = True, held: tuple[DataFrame, DataFrame] | None = None) -> tuple[DataFrame, DataFrame]:
    """(path and collective entropy, the stored index of the kept words' ids).  For ``value`` a leaf's word is its whole value.
    ``held``: what ``words_of`` has stored."""
    if measure == "value":
        index = materialize(leaves.select("entity", "dewey", "path", F.array(value_key(F.col("value"))).alias("terms")))
        counts = materialize(leafindex.path_terms(index))
        return leafindex.collective_entropy(counts), leafindex.build_index(index, counts)
    index, counts = held or words_of(leaves, stopwords)  # written once; all later passes read it
    single = leafindex.collective_entropy(counts if unit == "instance_term" else leafindex.path_terms(materialize(leafindex.leaf_index(leaves, unit, stopwords))))
    return single, leafindex.build_index(index, counts if eps <= 0 else leafindex.kept_terms(index, eps, upper, counts=counts))


def score_patterns(index: DataFrame, patterns: list[Pattern], k: int | None = 50, g: str = "square", select_by: str = "tpc", measure: str = "presence", symmetric: str = "ordered") -> tuple[DataFrame, set[str]]:
    """(pattern, size, score, score_kind; the names of those with instances) for patterns of one size, over ``build_index``.

    Pairs are counted without instance rows, many patterns or short leaves by products of whole entities, others only from words that can
    reach the top k; larger patterns join their instances once, into a stored table.  Neither join moves a leaf, as the index is dealt out by entity.
    """
    n, spark = patterns[0].size, index.sparkSession
    kind = F.lit({"presence": "PA", "occurrence": "OA", "value": "VA"}[measure]).alias("score_kind")
    if n == 2 and symmetric == "ordered" and measure != "occurrence" and products.fits(index, patterns):
        counts, singles = products.pair_counts(index, patterns)
        names = {r["pattern"] for r in singles[0].select("pattern").collect()}
        scored = correlation.value_affinity_of_pairs(counts, singles, g) if measure == "value" else correlation.pattern_scores(correlation.total_correlation(counts, n), n, k, select_by, g)
        return materialize(scored.select("pattern", "size", "score", kind)), names
    if n == 2 and symmetric == "ordered" and measure != "occurrence":
        with co_partitioned(spark):
            singles = joins.pair_singles(index, patterns)
            work = joins.pair_work(singles)
            names = set(work)
            if measure == "presence" and k is not None and select_by == "tpc" and sum(work.values()) > PAIR_ROWS:
                scored = correlation.pattern_scores(correlation.bounded_top_terms(index, patterns, k, singles), n, None, g=g)
            else:
                counts = materialize(joins.pair_counts_factorised(index, patterns))
                if measure == "value":
                    scored = correlation.value_affinity_of_pairs(counts, singles, g)
                else:
                    counts = counts.join(F.broadcast(singles[0]), "pattern").join(singles[1], ["pattern", "w1"]).join(singles[2], ["pattern", "w2"])
                    scored = correlation.pattern_scores(correlation.total_correlation(counts, n), n, k, select_by, g)
        return materialize(scored.select("pattern", "size", "score", kind)), names
    with co_partitioned(spark):
        found = materialize(joins.instances(index, patterns, symmetric))
    names = {r["pattern"] for r in joins.instance_counts(found).collect()}
    if measure == "value":
        scored = correlation.value_affinity(found.select("pattern", *[F.element_at(f"t{i}", 1).alias(f"v{i}") for i in range(1, n + 1)]), n, g)
    else:
        scored = correlation.pattern_scores(correlation.total_correlation(joins.subset_counts(found, n, measure == "occurrence"), n), n, k, select_by, g)
    return materialize(scored.select("pattern", "size", "score", kind)), names


def _singles(single: DataFrame) -> DataFrame:
    steps = F.split("path", "/")
    name = F.array_join(F.concat(steps, F.array_repeat(F.lit("-1"), F.size(steps) - 1)), " ")
    return single.select(name.alias("pattern"), F.lit(1).alias("size"), F.col("entropy").alias("score"), F.lit("collective").alias("score_kind"), "path")


def build_affinity(spark: SparkSession, leaves: DataFrame, max_size: int = 5, eps: float = 0.01, k: int | None = 50, g: str = "square", select_by: str = "tpc", unit: str = "instance_term", measure: str = "presence", repeated: set[str] | None = None, stopwords: list[str] | None = None, only_paths: set[str] | None = None, known: set[Pattern] = frozenset(), symmetric: str = "ordered", upper: bool = True) -> DataFrame:
    """pattern, size, score, score_kind.  ``measure``: presence, occurrence or value.

    Size 1 is the collective entropy before pruning.  Larger patterns never meet at the database root, as those are
    presence independent.  Patterns without instances drop out before the next size grows from the others.
    ``only_paths`` restricts the work to patterns that touch one of these paths, ``known`` are the others that have instances.
    """
    single, index = prepare(leaves, eps, unit, measure, stopwords, upper)
    out = _singles(single if only_paths is None else single.filter(F.col("path").isin(*only_paths))).drop("path")
    paths = {r["path"] for r in index.select("path").distinct().collect()}  # schema-sized
    pairs = seed(paths, repeated_prefixes(leaves) if repeated is None else repeated)
    alive: set[Pattern] = set()
    for n in range(2, max_size + 1):
        candidates = pairs if n == 2 else grow(alive, pairs)
        work = _in_order({p for p in candidates if only_paths is None or set(p.paths) & only_paths})
        scored, names = score_patterns(index, work, k, g, select_by, measure, symmetric) if work else (None, set())
        alive = {p for p in work if p.name in names} | {p for p in known if p.size == n}
        if n == 2:
            pairs = alive
        if scored is not None:
            out = out.unionByName(scored)
        if not alive:
            break
    return out


def leaves_of(leaves: DataFrame, names: set[str]) -> DataFrame:
    """The leaves on the root-paths of the named patterns; entropies and thresholds are a path's own, so others have no part in them."""
    return leaves.filter(F.col("path").isin(*sorted({q for n in names for q in pattern_of(parse_pattern(n)).paths})))


def affinity_of(leaves: DataFrame, names: set[str], eps: float = 0.01, k: int | None = 50, measure: str = "presence", held: tuple[DataFrame, DataFrame] | None = None, **options) -> DataFrame:
    """The rows that ``build_affinity`` would have for the named patterns, of any size, such as those of candidate answers.
    ``held``: what ``words_of`` has stored of ``leaves_of`` them."""
    own = [pattern_of(parse_pattern(n)) for n in names]
    single, index = prepare(leaves_of(leaves, names), eps, measure=measure, held=held)
    out = _singles(single).filter(F.col("pattern").isin(*names)).drop("path")
    for n in sorted({p.size for p in own} - {1}):
        out = out.unionByName(score_patterns(index, _in_order({p for p in own if p.size == n}), k, measure=measure, **options)[0])
    return out


def extend_affinity(spark: SparkSession, affinity: DataFrame, leaves: DataFrame, new_paths: set[str], **options) -> DataFrame:
    """Adds the patterns that touch new root-paths; all others keep their stored scores and are not joined again."""
    known = {pattern_of(parse_pattern(r["pattern"])) for r in affinity.filter("size > 1").select("pattern").collect()}  # schema-sized
    new = build_affinity(spark, leaves, only_paths=new_paths, known=known, **options)
    return affinity.unionByName(new.join(affinity.select("pattern"), "pattern", "left_anti").select(*affinity.columns))


def affinity_naive(leaves: list[tuple], max_size: int, k: int | None, g: str = "square") -> dict[str, float]:
    """Straightforward evaluation over all leaf tuples of an entity, without pruning; for small inputs and tests only.

    leaves: (entity, dewey, path, value).
    """
    import math
    import re
    from collections import Counter, defaultdict
    from itertools import permutations, product

    from treecorr.functions.patterns import pattern_from_leaves

    words = lambda v: sorted({w for w in re.split(r"[\W_]+", v.lower()) if w})
    own = defaultdict(list)
    for e, d, p, v in leaves:
        own[e].append((tuple(d), p, words(v)))
    found: dict[Pattern, set] = defaultdict(set)
    for group in own.values():
        for n in range(2, max_size + 1):
            for tup in permutations(range(len(group)), n):
                p = pattern_from_leaves([group[i][0] for i in tup], [group[i][1] for i in tup])
                if p.size == n and tuple(group[i][1] for i in tup) == p.paths and min(p.levels) > 0:
                    fits = all(_lca([group[i][0] for i in (tup[a], tup[b])]) == p.level(a, b) for a in range(n) for b in range(a + 1, n))
                    if fits:
                        found[p].add(tuple((group[i][0], tuple(group[i][2])) for i in tup))
    h = lambda counts, total: -sum(c / total * math.log2(c / total) for c in counts if c)
    out = {}
    for p, rows in found.items():
        n, total = p.size, len(rows)
        terms = {t for r in rows for t in product(*[x[1] for x in r])}
        scored = []
        for t in terms:
            events = Counter(tuple(w in x[1] for w, x in zip(t, r, strict=True)) for r in rows)
            single = [sum(t[i] in r[i][1] for r in rows) for i in range(n)]
            joint = h(events.values(), total)
            tpc = sum(h([c, total - c], total) for c in single) - joint
            scored.append((-round(tpc, 9), t, tpc / joint if joint > 1e-12 else 0.0))
        scored.sort()
        top = scored if k is None else scored[:k]
        factor = n * n / (n - 1) ** 2 if g == "square" else 1.0
        out[p.name] = factor * sum(x[2] for x in top) / len(top) if top else 0.0
    return out


def _lca(codes: list[tuple]) -> int:
    level = -1
    for a, b in zip(*codes, strict=False):
        if a != b:
            break
        level += 1
    return level


def save_affinity(affinity: DataFrame, path: str) -> None:
    affinity.coalesce(1).write.mode("overwrite").parquet(path)


def load_affinity(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(AFFINITY).parquet(path)
