"""The lattice of a chunk's cuts into tokens of at most max_len characters.

A lattice is a row (chunk, n, ps): ps holds the probability of each span, end by end and shortest first, so the span that
ends at i with j characters stands at offset(i) + j. Sums, best paths, draws and posteriors are folds over the ends in native
expressions, nothing leaves the JVM; the memory of a row is n * max_len. All masses are kept as logarithms, each step scaled by the
heaviest prefix in reach, so a chunk of any length is worked out alike; a prefix that no cut reaches has the logarithm -inf.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticetext.functions.keyed import keyed_uniform
from latticetext.operators.lm import NestedUnigramModel
from latticetext.plans.rules import sized

Empty = lambda kind: F.array().cast(f"array<{kind}>")


def _upto(n: Column) -> Column:
    return F.when(n > 0, F.sequence(F.lit(1), n)).otherwise(Empty("int"))


def spans_of(chunk: Column, max_len: int) -> Column:
    """Array of (i, j, token): spans that end at i with j characters, by i, then j."""
    at = lambda i: F.transform(F.sequence(F.lit(1), F.least(i, F.lit(max_len))), lambda j: F.struct(i.alias("i"), j.alias("j"), F.substring(chunk, i - j + 1, j).alias("token")))
    return F.flatten(F.transform(_upto(F.length(chunk)), at))


def candidate_spans(chunks: DataFrame, max_len: int = 8) -> DataFrame:
    """(chunk, i, j, token) of different chunks."""
    return chunks.select("chunk", F.inline(spans_of(F.col("chunk"), max_len)))


def lattices(chunks: DataFrame, probs: DataFrame, max_len: int = 8) -> DataFrame:
    """(chunk, n, ps) from different chunks and (token, p) of their tokens; a token without p has probability 0."""
    rows = candidate_spans(chunks.select("chunk"), max_len).join(probs, "token", "left").select("chunk", "i", "j", F.coalesce("p", F.lit(0.0)).alias("p"))
    grouped = rows.groupBy("chunk").agg(F.array_sort(F.collect_list(F.struct("i", "j", "p"))).alias("s"))
    return grouped.select("chunk", F.length("chunk").alias("n"), F.transform("s", lambda x: x["p"]).alias("ps"))


def model_lattices(chunks: DataFrame, model: NestedUnigramModel, max_len: int = 8) -> DataFrame:
    """Lattices under a model. The spelling of the spans that end at a place is that of those one place before times one share, so the
    characters are looked up once for each place, and only spans that are tokens of the model are looked up as such.
    """
    chunks = chunks.select("chunk")
    if model.end_symbol:  # a spelling then ends with a share of its own
        words = candidate_spans(chunks, max_len).select("token").distinct()
        return lattices(chunks, model.token_probs(words), max_len)
    places = chunks.select("chunk", F.posexplode(F.filter(F.split("chunk", ""), lambda c: c != "")).alias("i", "ch"))
    places = places.withColumn("prev", F.when(F.col("i") > 0, F.substring("chunk", F.col("i"), F.lit(1))))
    shares = model.char_shares(places).select("chunk", (F.col("i") + 1).alias("i"), F.lit(0).alias("j"), F.col("single").alias("x"), F.col("after").alias("y"))
    known = candidate_spans(chunks, max_len).join(sized(model.tokens), "token").select("chunk", "i", "j", F.col("n").cast("double").alias("x"), F.lit(0.0).alias("y"))
    rows = shares.unionByName(known).groupBy("chunk").agg(F.array_sort(F.collect_list(F.struct("i", "j", "x", "y"))).alias("s"))
    kind = "struct<g:array<double>,w:array<double>,ps:array<array<double>>>"
    empty = F.array().cast("array<double>")
    start = F.struct(empty.alias("g"), empty.alias("w"), F.array().cast("array<array<double>>").alias("ps")).cast(kind)
    alpha = model.priors.alpha

    def step(t: Column, r: Column) -> Column:
        longer = F.transform(F.slice(t["g"], 1, max_len - 1), lambda g: g * r["y"])
        place = F.transform(F.array(F.concat(F.array(r["x"]), longer)), lambda g: F.struct(g.alias("g"), F.transform(g, lambda v: v * alpha).alias("w"), F.array_append(t["ps"], t["w"]).alias("ps")))[0]
        token = F.struct(t["g"].alias("g"), F.transform(t["w"], lambda v, k: F.when(k + 1 == r["j"], v + r["x"]).otherwise(v)).alias("w"), t["ps"].alias("ps"))
        return F.when(r["j"] == 0, place).otherwise(token)

    whole = F.aggregate("s", start, step, lambda t: F.transform(F.flatten(F.array_append(t["ps"], t["w"])), lambda v: v / (model.total + alpha)))
    return rows.select("chunk", F.length("chunk").alias("n"), whole.alias("ps"))


def offset(i: Column, max_len: int) -> Column:
    """Where the spans that end at i begin in ps, less one."""
    full = max_len * (max_len - 1) // 2
    return F.when(i <= max_len, F.floor(i * (i - 1) / 2)).otherwise(full + (i - max_len) * max_len).cast("int")


def _NONE() -> Column:  # noqa: N802
    return F.lit(float("-inf"))


def _reach(masses: Column, i: Column, max_len: int) -> Column:
    """The logarithm of the heaviest of the prefixes that a span ending at i begins after; masses[1] is that of the empty one."""
    return F.array_max(F.slice(masses, F.greatest(i - max_len + 1, F.lit(1)), F.least(i, F.lit(max_len))))


def _summed(masses: Column, i: Column, span: Callable[[Column], Column], max_len: int) -> Column:
    """ln of the sum over j of span(j) * exp(masses[i - j + 1]), scaled by the heaviest."""

    def scaled(top: Column) -> Column:
        total = F.aggregate(F.sequence(F.lit(1), F.least(i, F.lit(max_len))), F.lit(0.0), lambda s, j: s + span(j) * F.exp(F.element_at(masses, i - j + 1) - top))
        return F.when(top == _NONE(), _NONE()).otherwise(F.coalesce(top + F.ln(total), _NONE()))

    return F.transform(F.array(_reach(masses, i, max_len)), scaled)[0]


def prefix_masses(max_len: int = 8, ps: str = "ps", n: str = "n") -> Column:
    """a: the logarithm of the summed weight of all cuts of each prefix, a[1] = 0 standing for the empty one."""
    step = lambda a, i: F.array_append(a, _summed(a, i, lambda j: F.element_at(F.col(ps), offset(i, max_len) + j), max_len))
    return F.aggregate(_upto(F.col(n)), F.array(F.lit(0.0)), step)


def forward_table(lats: DataFrame, max_len: int = 8) -> DataFrame:
    """The lattice with a: logarithms of the prefix masses."""
    return lats.withColumn("a", prefix_masses(max_len))


def scaled_forward(lats: DataFrame, max_len: int = 8) -> DataFrame:
    """The lattice with ln_z: the logarithm of its weight, by a fold that holds max_len numbers, each step scaled to one."""

    def step(s: Column, i: Column) -> Column:
        inner = F.aggregate(F.sequence(F.lit(1), F.least(i, F.lit(max_len))), F.lit(0.0), lambda t, j: t + F.element_at(F.col("ps"), offset(i, max_len) + j) * F.element_at(s["win"], -j))
        x = F.array(F.struct(inner.alias("z"), s["win"].alias("win"), s["ln"].alias("ln")))
        return F.transform(x, lambda t: F.struct(F.transform(F.slice(F.array_append(t["win"], t["z"]), -F.least(F.size(t["win"]) + 1, F.lit(max_len)), max_len), lambda v: v / t["z"]).alias("win"), (t["ln"] + F.ln(t["z"])).alias("ln")))[0]

    start = F.struct(F.array(F.lit(1.0)).alias("win"), F.lit(0.0).alias("ln"))
    return lats.withColumn("ln_z", F.aggregate(_upto(F.col("n")), start, step, lambda s: s["ln"]))


def _chase(lengths: Column, n: Column, chunk: Column) -> Column:
    """Tokens from the tail: lengths[i] is that of the token that ends at i."""
    start = F.struct(n.cast("int").alias("i"), Empty("string").alias("t"))

    def step(s: Column, _: Column) -> Column:
        j = F.element_at(lengths, s["i"])
        went = F.struct((s["i"] - j).cast("int").alias("i"), F.array_append(s["t"], F.substring(chunk, s["i"] - j + 1, j)).alias("t"))
        return F.when(s["i"] > 0, went).otherwise(s)

    return F.aggregate(_upto(n), start, step, lambda s: F.reverse(s["t"]))


#: A window of weights below LOW is multiplied by 1 / LOW, a power of two, so no digit changes and ties stay ties.
LOW = 2.0**-300


def best_cut(lats: DataFrame, max_len: int = 8, logs: bool = False) -> DataFrame:
    """(chunk, cut): the single best cut, of equals the longer last token.

    Weights are products, of which the last max_len are held and scaled; logs=True adds logarithms instead, for weights that span more
    than a window of numbers can.
    """
    if logs:
        lats = lats.withColumn("ps", F.transform("ps", lambda p: F.when(p > 0, F.ln(p)).otherwise(_NONE())))

    def scaled(win: Column) -> Column:
        return win if logs else F.transform(F.array(win), lambda w: F.when(F.array_max(w).between(F.lit(1e-300), F.lit(LOW)), F.transform(w, lambda x: x / LOW)).otherwise(w))[0]

    def step(s: Column, i: Column) -> Column:
        weight = lambda p, b: p + b if logs else p * b
        each = F.transform(F.sequence(F.lit(1), F.least(i, F.lit(max_len))), lambda j: F.struct(weight(F.element_at(F.col("ps"), offset(i, max_len) + j), F.element_at(s["b"], -j)).alias("w"), j.alias("j")))
        top = F.array(F.array_max(each))
        win = lambda m: F.slice(F.array_append(s["b"], m["w"]), -F.least(F.size(s["b"]) + 1, F.lit(max_len)), max_len)
        return F.transform(top, lambda m: F.struct(scaled(win(m)).alias("b"), F.array_append(s["l"], m["j"]).alias("l")))[0]

    start = F.struct(F.array(F.lit(0.0 if logs else 1.0)).alias("b"), Empty("int").alias("l"))
    lengths = F.aggregate(_upto(F.col("n")), start, step, lambda s: s["l"])
    return lats.withColumn("_l", lengths).select("chunk", _chase(F.col("_l"), F.col("n"), F.col("chunk")).alias("cut"))


def sample_cut(lats: DataFrame, seed: int, epoch: int, key: list[str], max_len: int = 8) -> DataFrame:
    """(*key, chunk, cut): one cut drawn from the tail, for lattices with a (forward_table()) and the columns of key.

    The choice at each end depends on its own keyed uniform and on the lattice alone; a path reads each end at most once, so choices
    are independent draws. At end i the smallest length is taken whose running share of A[i] exceeds the uniform.
    """

    def length(i: Column) -> Column:
        last = F.least(i, F.lit(max_len))

        def drawn(g: Column) -> Column:  # masses relative to the heaviest in reach
            def step(s: Column, j: Column) -> Column:
                t = s["t"] + F.element_at(F.col("ps"), offset(i, max_len) + j) * F.exp(F.element_at(F.col("a"), i - j + 1) - g["top"])
                found = F.when(s["j"] > 0, s["j"]).when(t > g["goal"], j).otherwise(0)
                return F.struct(t.alias("t"), found.alias("j"))

            start = F.struct(F.lit(0.0).alias("t"), F.lit(0).alias("j"))
            return F.aggregate(F.sequence(F.lit(1), last), start, step, lambda s: F.when(s["j"] > 0, s["j"]).otherwise(last))

        top = _reach(F.col("a"), i, max_len)
        goal = keyed_uniform(seed, epoch, *[F.col(k) for k in key], i) * F.exp(F.element_at(F.col("a"), i + 1) - top)
        return F.transform(F.array(F.struct(top.alias("top"), goal.alias("goal"))), drawn)[0]

    with_lengths = lats.withColumn("_l", F.transform(_upto(F.col("n")), length))
    return with_lengths.select(*key, "chunk", _chase(F.col("_l"), F.col("n"), F.col("chunk")).alias("cut"))


def span_marginals(lats: DataFrame, max_len: int = 8) -> DataFrame:
    """(chunk, i, j, token, posterior): the share of all cuts' weight that goes through each span.

    Suffix masses are a fold from the other end: b holds those of the suffixes that begin at n, n - 1, and so on.
    """

    def back(b: Column, k: Column) -> Column:  # the suffix of k characters begins after n - k
        return F.array_append(b, _summed(b, k, lambda j: F.element_at(F.col("ps"), offset(F.col("n") - k + j, max_len) + j), max_len))

    both = forward_table(lats, max_len).withColumn("b", F.aggregate(_upto(F.col("n")), F.array(F.lit(0.0)), back))
    z = F.element_at(F.col("a"), F.col("n") + 1)
    share = lambda x: F.exp(F.element_at(F.col("a"), x["i"] - x["j"] + 1) + F.element_at(F.col("b"), F.col("n") - x["i"] + 1) - z)
    value = lambda x: F.element_at(F.col("ps"), offset(x["i"], max_len) + x["j"]) * share(x)
    rows = F.transform(spans_of(F.col("chunk"), max_len), lambda x: F.struct(x["i"].alias("i"), x["j"].alias("j"), x["token"].alias("token"), value(x).alias("posterior")))
    return both.select("chunk", F.inline(rows))


def n_best_cuts(lats: DataFrame, k: int, max_len: int = 8) -> DataFrame:
    """(chunk, rank, cut, ln_weight, weight): the k heaviest cuts. Each prefix keeps k (ln weight, cut) pairs; ties by the cut's text."""
    lats = lats.withColumn("ps", F.transform("ps", lambda p: F.when(p > 0, F.ln(p)).otherwise(_NONE())))
    shape = "array<array<struct<w:double,cut:array<string>>>>"

    def step(s: Column, i: Column) -> Column:
        longer = lambda j: F.transform(F.element_at(s, i - j + 1), lambda c: F.struct((c["w"] + F.element_at(F.col("ps"), offset(i, max_len) + j)).alias("w"), F.array_append(c["cut"], F.substring(F.col("chunk"), i - j + 1, j)).alias("cut")))
        each = F.flatten(F.transform(F.sequence(F.lit(1), F.least(i, F.lit(max_len))), longer))
        order = lambda x, y: F.when(x["w"] > y["w"], -1).when(x["w"] < y["w"], 1).when(F.array_join(x["cut"], "/") < F.array_join(y["cut"], "/"), -1).otherwise(1)
        return F.array_append(s, F.slice(F.array_sort(each, order), 1, k))

    start = F.array(F.array(F.struct(F.lit(0.0).alias("w"), Empty("string").alias("cut")))).cast(shape)
    kept = lats.withColumn("_k", F.element_at(F.aggregate(_upto(F.col("n")), start, step), -1))
    rows = kept.select("chunk", F.posexplode("_k").alias("r", "c"))
    return rows.select("chunk", (F.col("r") + 1).alias("rank"), F.col("c.cut").alias("cut"), F.col("c.w").alias("ln_weight"), F.exp("c.w").alias("weight"))


def enumerate_cuts(lats: DataFrame, max_len: int = 8) -> DataFrame:
    """(chunk, cut, weight) of every cut: a check of the folds on short chunks (2 ** (n - 1) cuts each)."""
    masks = F.explode(F.sequence(F.lit(0).cast("long"), F.pow(F.lit(2), F.col("n") - 1).cast("long") - 1))

    def borders(mask: Column) -> Column:
        inner = F.filter(F.when(F.col("n") > 1, F.sequence(F.lit(1), F.col("n") - 1)).otherwise(Empty("int")), lambda i: F.pmod(F.floor(mask / F.pow(F.lit(2), i - 1)), F.lit(2)) == 1)
        return F.concat(F.array(F.lit(0)), inner, F.array(F.col("n")))

    rows = lats.select("*", masks.alias("m")).withColumn("e", borders(F.col("m")))
    ends = F.sequence(F.lit(2), F.size("e"))
    spans = F.transform(ends, lambda k: F.struct(F.element_at(F.col("e"), k).alias("i"), (F.element_at(F.col("e"), k) - F.element_at(F.col("e"), k - 1)).alias("j")))
    rows = rows.withColumn("s", spans).filter(F.forall("s", lambda x: x["j"] <= max_len))
    weight = F.aggregate("s", F.lit(1.0), lambda w, x: w * F.element_at(F.col("ps"), offset(x["i"], max_len) + x["j"]))
    cut = F.transform("s", lambda x: F.substring(F.col("chunk"), x["i"] - x["j"] + 1, x["j"]))
    return rows.select("chunk", cut.alias("cut"), weight.alias("weight"))
