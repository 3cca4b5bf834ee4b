"""Language identification by prediction by partial matching (PPM).

Training counts, for every language, how often each byte followed each context of
0 to ``max_order`` bytes. The context trees are then frozen. The code length of a
byte is that of PPM with escape method C and no exclusions: the longest known
context is tried first; if the byte never followed it, the escape event is paid
for and the context loses its oldest byte; below order 0 every byte costs 8 bits.
The language whose tree codes the text in the fewest bits is predicted.

Scoring is exact and vectorised. Because the statistics are frozen, the price of a
byte depends only on the last ``max_order + 1`` bytes, so prices are tabulated for
all n-grams of any tree; a text is turned into n-gram numbers by one table look-up
per order, and prices are summed as integers (units of 2**-16 bit), which makes a
score independent of batch and partition borders.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

UNIT = 65536
PAD = 10  # a text starts as a new line does
#: Bounds of ``fit_bounds``, in bits per byte, and what a text of any length may need besides.
SPREAD, LEAST_BITS, START_BITS = 2.5, 5.0, 64
LETTER = regex.compile(r"\p{L}")


@dataclass
class PPMModel:
    """Price tables of all languages over the union of their context trees.

    ``child[k]`` maps (node of order k - 1, byte) to the n-gram of k + 1 bytes;
    number 0 means no tree has it. ``price[k][g]`` and ``escape[k][g]`` have one
    column per language.
    """

    langs: list[str]
    order: int
    child: list[np.ndarray] = field(default_factory=list)
    price: list[np.ndarray] = field(default_factory=list)
    escape: list[np.ndarray] = field(default_factory=list)


def ngram_codes(data: np.ndarray, width: int) -> np.ndarray:
    """Codes of the ``width``-byte windows that end at positions width-1, width, ..."""
    n = len(data) - width + 1
    code = np.zeros(max(n, 0), dtype=np.uint64)
    for j in range(width):
        code = (code << np.uint64(8)) | data[j : j + n].astype(np.uint64)
    return code


def count_windows(texts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct windows of ``width`` bytes over the texts, each padded at its start."""
    pad = bytes([PAD]) * (width - 1)
    parts = [ngram_codes(np.frombuffer(pad + t, np.uint8), width) for t in texts if t]
    if not parts:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    return np.unique(np.concatenate(parts), return_counts=True)


def build_model(
    counts: dict[str, tuple[np.ndarray, np.ndarray]], order: int
) -> PPMModel:
    """Freeze the trees. ``counts`` has, per language, windows of order + 1 bytes."""
    langs = sorted(counts)
    model = PPMModel(langs, order)
    # per order: each language's n-grams and counts, from the windows' last bytes
    seen: list[list[tuple[np.ndarray, np.ndarray]]] = []
    for k in range(order + 1):
        mask = np.uint64((1 << (8 * (k + 1))) - 1)
        level = []
        for lang in langs:
            grams, n = counts[lang]
            keys, back = np.unique(grams & mask, return_inverse=True)
            level.append((keys, np.bincount(back, weights=n).astype(np.float64)))
        seen.append(level)
    # nodes: all n-grams of any language, and the contexts that longer ones need
    nodes: list[np.ndarray] = [np.empty(0, np.uint64)] * (order + 1)
    for k in range(order, -1, -1):
        need = [keys for keys, _ in seen[k]]
        if k < order:
            need.append(nodes[k + 1] >> np.uint64(8))
        nodes[k] = np.unique(np.concatenate(need))
    nodes[0] = np.arange(256, dtype=np.uint64)
    for k in range(order + 1):
        here = nodes[k]
        above = nodes[k - 1] if k else np.zeros(1, np.uint64)
        parent = here >> np.uint64(8)
        slot = np.searchsorted(above, parent) + 1 if k else np.zeros(256, np.int64)
        child = np.zeros((len(above) + 1) * 256 if k else 256, dtype=np.int32)
        child[slot * 256 + (here & np.uint64(255)).astype(np.int64)] = np.arange(1, len(here) + 1)
        price = np.zeros((len(here) + 1, len(langs)), dtype=np.int64)
        escape = np.zeros((len(above) + 1, len(langs)), dtype=np.int64)
        low = here & np.uint64((1 << (8 * k)) - 1)
        for j, (keys, n) in enumerate(seen[k]):
            ctx, inv = np.unique(keys >> np.uint64(8), return_inverse=True)
            total, kinds = np.bincount(inv, weights=n), np.bincount(inv).astype(np.float64)
            room = np.log2(total + kinds)
            fee = np.rint((room - np.log2(kinds)) * UNIT).astype(np.int64)
            escape[np.searchsorted(above, ctx) + 1, j] = fee
            if k:
                price[1:, j] = model.price[k - 1][np.searchsorted(nodes[k - 1], low) + 1, j]
                price[1:, j] += escape[slot, j]
            else:
                price[1:, j] = 8 * UNIT + escape[1, j]
            price[np.searchsorted(here, keys) + 1, j] = np.rint((room[inv] - np.log2(n)) * UNIT)
        model.child.append(child)
        model.price.append(price.astype(np.int32))
        model.escape.append(escape.astype(np.int32))
    return model


def _segment_bits(model: PPMModel, data: np.ndarray, starts: np.ndarray) -> np.ndarray:
    """Code lengths per segment; every segment begins with ``order`` context bytes."""
    order = model.order
    ids = [model.child[0][data]]
    for k in range(1, order + 1):
        nxt = np.zeros(len(data), np.int32)
        nxt[1:] = model.child[k][ids[-1][:-1].astype(np.int64) * 256 + data[1:]]
        ids.append(nxt)
    top = ids[order]
    cost = model.price[order][top]
    missing = np.flatnonzero(top == 0)
    k = order
    while k > 0 and len(missing):
        prev = np.where(missing > 0, ids[k - 1][missing - 1], 0)
        cost[missing] += model.escape[k][prev]
        k -= 1
        here = ids[k][missing]
        cost[missing] += model.price[k][here]
        missing = missing[here == 0]
    ends = np.append(starts[1:], len(data))
    for j in range(order):  # context bytes are not coded
        cost[starts + j] = 0
    assert (ends - starts > order).all()
    return np.add.reduceat(cost, starts, axis=0, dtype=np.int64)


def code_lengths(model: PPMModel, texts: list[bytes], chunk: int = 1 << 18) -> np.ndarray:
    """Bits (in units of 2**-16) of every text under every language, exactly.

    Texts of any length are cut into segments of at most ``chunk`` bytes that
    carry their preceding context, so memory stays bounded and sums are exact.
    """
    out = np.zeros((len(texts), len(model.langs)), dtype=np.int64)
    pad = bytes([PAD]) * model.order
    parts: list[bytes] = []
    owner: list[int] = []
    size = 0

    def flush() -> None:
        nonlocal size
        if parts:
            starts = np.cumsum([0] + [len(p) for p in parts[:-1]])
            bits = _segment_bits(model, np.frombuffer(b"".join(parts), np.uint8), starts)
            np.add.at(out, owner, bits)
        parts.clear()
        owner.clear()
        size = 0

    for i, text in enumerate(texts):
        for at in range(0, len(text), chunk):
            head = pad if at == 0 else text[at - model.order : at]
            piece = head + text[at : at + chunk]
            if size + len(piece) > chunk + model.order:
                flush()
            parts.append(piece)
            owner.append(i)
            size += len(piece)
    flush()
    return out


def predict(model: PPMModel | None, texts: list[str | None]) -> tuple[list[str], list[float]]:
    """``und`` and 0 for null, for a text with no letter and without any model."""
    return judge(model, texts)[:2]


def judge(model: PPMModel | None, texts: list[str | None], bounds: dict[str, float] | None = None) -> tuple[list[str], list[float], list[bool]]:
    """As ``predict``; and whether the text is coded as texts of its language are (see ``fit_bounds``)."""
    langs, scores, known = ["und"] * len(texts), [0.0] * len(texts), [False] * len(texts)
    if model is None or not model.langs:
        return langs, scores, known
    live = [i for i, t in enumerate(texts) if t is not None and LETTER.search(t)]
    if not live:
        return langs, scores, known
    data = [texts[i].encode("utf-8", "surrogatepass") for i in live]
    bits = code_lengths(model, data)
    best = bits.argmin(axis=1)  # ties: the first language in order of name
    least = bits.min(axis=1)
    gap = (bits - least[:, None]) / UNIT
    share = 1.0 / np.exp2(-np.minimum(gap, 1000.0)).sum(axis=1)
    for row, i in enumerate(live):
        langs[i], scores[i] = model.langs[best[row]], float(share[row])
        known[i] = bool(least[row] / UNIT <= (bounds or {}).get(langs[i], 8.0) * len(data[row]) + START_BITS)
    return langs, scores, known


def fit_bounds(
    docs: DataFrame, model: PPMModel | None, text: str = "text", lang: str = "lang", key: str = "doc_id", max_docs_per_lang: int = 2000
) -> dict[str, float]:
    """Most bits per byte of a text of each language, from the sample that ``train`` learns from.

    The bound is ``SPREAD`` times the bits per byte of the language's training texts, and no
    less than ``LEAST_BITS``, as the trees of a small sample code its own texts too well.
    Texts that no tree has learned need about 8 bits and the escapes above that.
    """
    sample = labelled_sample(docs, text, lang, key, max_docs_per_lang)
    if model is None or sample is None:
        return {}
    held = docs.sparkSession.sparkContext.broadcast(model)

    def weigh(batches):
        for pdf in batches:
            data = [t.encode("utf-8", "surrogatepass") for t in pdf["t"]]
            bits = code_lengths(held.value, data)
            own = np.searchsorted(held.value.langs, pdf["l"].tolist())
            yield pd.DataFrame({"l": pdf["l"], "bits": bits[np.arange(len(data)), own], "size": [len(t) for t in data]})

    sums = sample.mapInPandas(weigh, "l string, bits long, size long").groupBy("l").agg(F.sum("bits").alias("b"), F.sum("size").alias("n"))
    return {r["l"]: max(LEAST_BITS, SPREAD * r["b"] / UNIT / max(1, r["n"])) for r in sums.collect()}


def labelled_sample(docs: DataFrame, text: str, lang: str, key: str, max_docs_per_lang: int) -> DataFrame | None:
    """(l, t) of the rows that training learns from; None without a labelled row."""
    rows = docs.select(
        F.col(key).alias("k"), F.col(text).alias("t"), F.col(lang).alias("l")
    ).where(F.col("l").isNotNull() & F.col("t").isNotNull())
    sizes = {r["l"]: r["n"] for r in rows.groupBy("l").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return None
    cut_at = F.create_map(
        *[F.lit(x) for pair in ((k, min(1.0, max_docs_per_lang / n)) for k, n in sizes.items()) for x in pair]
    )
    draw = F.pmod(F.xxhash64(F.coalesce(F.col("k").cast("string"), F.lit("")), F.lit(7)), F.lit(1 << 20))
    return rows.where(draw < cut_at[F.col("l")] * F.lit(1 << 20)).select("l", "t")


def train(
    docs: DataFrame,
    text: str = "text",
    lang: str = "lang",
    key: str = "doc_id",
    max_order: int = 3,
    max_docs_per_lang: int = 2000,
) -> PPMModel | None:
    """Fit the trees on a bounded sample of labelled rows.

    The bound: in expectation at most ``max_docs_per_lang`` whole texts of each
    language, chosen by a hash of ``key``. Rows whose language or text is null
    take no part; without any labelled row there is no model (None). Counting is
    distributed; what reaches the driver is the bounded table of distinct
    windows of the sample.
    """
    sample = labelled_sample(docs, text, lang, key, max_docs_per_lang)
    if sample is None:
        return None
    width = max_order + 1

    def count(batches):
        for pdf in batches:
            for name, group in pdf.groupby("l")["t"]:
                grams, n = count_windows([t.encode("utf-8", "surrogatepass") for t in group], width)
                yield pd.DataFrame({"l": name, "g": grams.astype(np.int64), "n": n})

    table = (
        sample.mapInPandas(count, "l string, g long, n long")
        .groupBy("l", "g").agg(F.sum("n").alias("n")).toPandas()
    )
    counts = {
        name: (part["g"].to_numpy().astype(np.uint64), part["n"].to_numpy())
        for name, part in table.groupby("l")
    }
    return build_model(counts, max_order) if counts else None


def predict_column(model: PPMModel | None, spark, text: str = "text", bounds: dict[str, float] | None = None) -> Column:
    """Column expression: struct (lang_pred string, score double, known boolean) for a text column."""
    held = spark.sparkContext.broadcast((model, bounds))

    @F.pandas_udf("lang_pred string, score double, known boolean")
    def ppm(texts: pd.Series) -> pd.DataFrame:
        own, limits = held.value
        langs, scores, known = judge(own, [t if isinstance(t, str) else None for t in texts], limits)
        return pd.DataFrame({"lang_pred": langs, "score": scores, "known": known})

    # not evaluated twice where a filter and a projection use it
    return ppm.asNondeterministic()(F.col(text))


def identify(
    docs: DataFrame,
    model: PPMModel | None,
    text: str = "text",
    key: str = "doc_id",
) -> DataFrame:
    """(key, lang_pred, score) for every row of ``docs``, repeated rows included.

    Null text, empty text and texts without a letter: ``und``, score 0. The score
    is the posterior of the best language under equal priors. Other columns of
    ``docs`` are not read, so their names cannot clash.
    """
    col = predict_column(model, docs.sparkSession, text)
    return docs.select(F.col(key), col.alias("p")).select(key, "p.lang_pred", "p.score")


def held_out(key: str = "doc_id") -> Column:
    """True where crc32 of the id as text leaves 2 when divided by 4; null ids: false."""
    return F.coalesce(F.crc32(F.col(key).cast("string")) % 4 == 2, F.lit(False))
