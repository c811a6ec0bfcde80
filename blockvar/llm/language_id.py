"""Language identification by a byte convolutional network, trained in numpy.

A text is cut into consecutive windows of ``WIDTH`` bytes that cover all of it (the last one is padded with 0). Each
window passes an 8-dimensional byte embedding, filters of several widths, rectification, maximum over the window and a
softmax; the text's probabilities are the mean over its windows, weighted by their bytes.

Defined cases: a null text and one without letters are ``und`` with score 0; training ignores rows with a null
language, text or id; a null id counts as held out; if no labelled row exists every text is ``und``; repeated rows are predicted alike; columns other
than those named are ignored.
"""

from __future__ import annotations

import binascii
from collections.abc import Callable, Iterable, Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from blockvar.llm.common import free_column, give_back, materialise, slices, utf8

WIDTH = 256
EMBED = 8
FILTERS = {2: 16, 3: 24, 4: 24, 5: 16}
#: Bound of the labelled sample: documents of each language, and windows of each document, spread over its length.
DOCS_PER_LANG, WINDOWS_PER_DOC = 400, 4
SAMPLE_PARTS = 40
UNKNOWN = "und"
LETTER = regex.compile(r"\p{L}")


def windows_of(raw: bytes, width: int = WIDTH) -> np.ndarray:
    n = max(1, -(-len(raw) // width))
    out = np.zeros(n * width, np.uint8)
    out[: len(raw)] = np.frombuffer(raw, np.uint8)
    return out.reshape(n, width)


class ByteNetwork:
    """Weights and the forward and backward pass."""

    def __init__(self, langs: list[str], seed: int = 7):
        rng = np.random.default_rng(seed)
        self.langs, features = langs, sum(FILTERS.values())
        self.p = {"emb": rng.normal(0, 0.5, (256, EMBED)), "out": rng.normal(0, 0.1, (features, len(langs))), "bias": np.zeros(len(langs))}
        for w, n in FILTERS.items():
            self.p |= {f"conv{w}": rng.normal(0, (w * EMBED) ** -0.5, (w * EMBED, n)), f"shift{w}": np.zeros(n)}
        self.p = {k: v.astype(np.float32) for k, v in self.p.items()}

    def pooled(self, x: np.ndarray) -> tuple[np.ndarray, dict]:
        e = self.p["emb"][x]
        n, size, _ = e.shape
        flat, kept, out = e.reshape(n, -1), {}, []
        for w in FILTERS:
            view = np.lib.stride_tricks.as_strided(flat, (n, size - w + 1, w * EMBED), (flat.strides[0], EMBED * flat.itemsize, flat.itemsize))
            z = (view.reshape(-1, w * EMBED) @ self.p[f"conv{w}"]).reshape(n, size - w + 1, -1)
            at = z.argmax(1) if kept is not None else None
            top = np.take_along_axis(z, at[:, None, :], 1)[:, 0] + self.p[f"shift{w}"]
            kept[w] = (view, at, top > 0)
            out.append(np.maximum(top, 0))
        return np.concatenate(out, 1), kept

    def probabilities(self, x: np.ndarray) -> np.ndarray:
        """Softmax of each window, in blocks that keep the temporaries small."""
        out = []
        for a in range(0, len(x), 128):
            e = self.p["emb"][x[a : a + 128]]
            n, size, _ = e.shape
            flat, tops = e.reshape(n, -1), []
            for w in FILTERS:
                view = np.lib.stride_tricks.as_strided(flat, (n, size - w + 1, w * EMBED), (flat.strides[0], EMBED * flat.itemsize, flat.itemsize))
                tops.append((view.reshape(-1, w * EMBED) @ self.p[f"conv{w}"]).reshape(n, size - w + 1, -1).max(1) + self.p[f"shift{w}"])
            z = np.maximum(np.concatenate(tops, 1), 0) @ self.p["out"] + self.p["bias"]
            z = np.exp(z - z.max(1, keepdims=True))
            out.append(z / z.sum(1, keepdims=True))
        return np.concatenate(out) if out else np.zeros((0, len(self.langs)), np.float32)

    def gradient(self, x: np.ndarray, y: np.ndarray) -> dict:
        h, kept = self.pooled(x)
        z = h @ self.p["out"] + self.p["bias"]
        z = np.exp(z - z.max(1, keepdims=True))
        dz = z / z.sum(1, keepdims=True)
        dz[np.arange(len(y)), y] -= 1
        dz /= len(y)
        g, dh, a = {"out": h.T @ dz, "bias": dz.sum(0), "emb": np.zeros_like(self.p["emb"])}, dz @ self.p["out"].T, 0
        for w, n in FILTERS.items():
            view, at, on = kept[w]
            d = dh[:, a : a + n] * on
            a += n
            best = view[np.arange(len(x))[:, None], at]  # the window under each filter's maximum
            g[f"conv{w}"] = np.einsum("bfi,bf->if", best, d)
            g[f"shift{w}"] = d.sum(0)
            back = (d[:, :, None] * self.p[f"conv{w}"].T[None]).reshape(len(x), n, w, EMBED)
            spots = x[np.arange(len(x))[:, None, None], at[:, :, None] + np.arange(w)]
            np.add.at(g["emb"], spots.ravel(), back.reshape(-1, EMBED))
        return g

    def train(self, x: np.ndarray, y: np.ndarray, epochs: int = 6, batch: int = 64, rate: float = 4e-3, seed: int = 11) -> ByteNetwork:
        """Adam over shuffled batches; the rate falls linearly to 0."""
        rng = np.random.default_rng(seed)
        m, v, t = {k: np.zeros_like(a) for k, a in self.p.items()}, {k: np.zeros_like(a) for k, a in self.p.items()}, 0
        steps = epochs * -(-len(y) // batch)
        for _ in range(epochs):
            order = rng.permutation(len(y))
            for a in range(0, len(y), batch):
                t += 1
                for k, d in self.gradient(x[order[a : a + batch]], y[order[a : a + batch]]).items():
                    m[k] = 0.9 * m[k] + 0.1 * d
                    v[k] = 0.999 * v[k] + 0.001 * d * d
                    self.p[k] -= (rate * (1 - t / (steps + 1)) * (m[k] / (1 - 0.9**t)) / (np.sqrt(v[k] / (1 - 0.999**t)) + 1e-8)).astype(np.float32)
        return self


def training_fold(doc_id: Column) -> Column:
    """True for documents that may be learned from."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 5 != 0


def sampled_ids(rows: DataFrame, per_lang: int) -> list:
    """Ids (column i) of at most ``per_lang`` rows of each language (column l), chosen by a hash of the id.

    Ids are ranked first, by language and a bucket of the hash, so that no task ranks a whole language and texts move
    for the sample alone.
    """
    order = rows.select("i", "l").withColumn("h", F.xxhash64("i")).withColumn("part", F.pmod("h", F.lit(SAMPLE_PARTS)))
    ranked = order.withColumn("k", F.row_number().over(Window.partitionBy("l", "part").orderBy("h", "i"))).where(F.col("k") <= max(1, per_lang // SAMPLE_PARTS))
    return [r["i"] for r in ranked.select("i").distinct().collect()]


def labelled_sample(docs: DataFrame, per_lang: int = DOCS_PER_LANG, per_doc: int = WINDOWS_PER_DOC, text: str = "text", lang: str = "lang", doc_id: str = "doc_id") -> tuple[np.ndarray, list[str]]:
    """Windows and their languages from at most ``per_lang`` documents of each language, chosen by a hash of the id."""
    rows = docs.select(F.col(doc_id).alias("i"), F.col(lang).alias("l"), F.col(text).alias("t")).where("l IS NOT NULL AND t IS NOT NULL").where(training_fold(F.col("i")))
    chosen = sampled_ids(rows, per_lang)

    def cut(frames: Iterable[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for frame in frames:
            langs, wins = [], []
            for label, t in zip(frame["l"], frame["t"], strict=True):
                w = windows_of(utf8(t))
                for j in sorted({int(k) for k in np.linspace(0, len(w) - 1, per_doc)}):
                    langs.append(label)
                    wins.append(w[j].tobytes())
            yield pd.DataFrame({"l": langs, "w": wins})

    found = rows.where(F.col("i").isin(chosen)).mapInPandas(cut, "l string, w binary").toPandas() if chosen else pd.DataFrame({"l": [], "w": []})
    found = found.sort_values(["l", "w"], kind="stable")
    return np.frombuffer(b"".join(map(bytes, found["w"])), np.uint8).reshape(-1, WIDTH), list(found["l"])


def train_network(docs: DataFrame, **names: str) -> ByteNetwork:
    x, labels = labelled_sample(docs, **names)
    langs = sorted(set(labels))
    net = ByteNetwork(langs or [UNKNOWN])
    return net.train(x, np.array([langs.index(a) for a in labels])) if langs else net


def predict_texts(net: ByteNetwork, raw: list[bytes]) -> tuple[list[str], list[float]]:
    """Language and score of each text, all windows of all texts in one pass."""
    lettered = [bool(LETTER.search(x.decode("utf-8", "replace"))) for x in raw]
    wins = [windows_of(x) if ok else np.zeros((0, WIDTH), np.uint8) for x, ok in zip(raw, lettered, strict=True)]
    p = net.probabilities(np.concatenate(wins)) if wins else np.zeros((0, 1))
    langs, scores, a = [], [], 0
    for x, w, ok in zip(raw, wins, lettered, strict=True):
        if not ok:
            langs.append(UNKNOWN)
            scores.append(0.0)
            continue
        weight = np.full(len(w), WIDTH, np.float64)
        weight[-1] = len(x) - WIDTH * (len(w) - 1)
        mean = weight @ p[a : a + len(w)] / weight.sum()
        a += len(w)
        langs.append(net.langs[int(mean.argmax())])
        scores.append(round(float(min(1.0, mean.max())), 6))
    return langs, scores


def predicted(net: ByteNetwork) -> Callable[[Column], Column]:
    """The network as a column function of a text; only texts travel to Python, so other columns cost nothing."""
    kind = pa.struct([("lang", pa.string()), ("score", pa.float64())])

    def run(texts: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for whole in texts:
            langs, scores = [], []
            for part in slices(pa.RecordBatch.from_arrays([whole], names=["t"]), "t", 1 << 19):
                one, two = predict_texts(net, [x or b"" for x in pc.cast(part.column("t"), pa.binary()).to_pylist()])
                langs += one
                scores += two
            yield pa.StructArray.from_arrays([pa.array(langs, pa.string()), pa.array(scores, pa.float64())], fields=list(kind))
        give_back()

    run.__annotations__ = {"texts": Iterator[pa.Array], "return": Iterator[pa.Array]}
    return F.arrow_udf(run, "lang string, score double")


def identify_languages(docs: DataFrame, net: ByteNetwork | None = None, text: str = "text", lang: str = "lang", doc_id: str = "doc_id") -> DataFrame:
    """Every column of ``docs`` with ``lang_pred`` and ``lang_score`` after it (renamed with underscores if taken)."""
    net = net or train_network(docs, text=text, lang=lang, doc_id=doc_id)
    found = predicted(net)(F.col(f"`{text}`").cast("string"))
    held = free_column(docs, "lang_found")
    pred, score = free_column(docs, "lang_pred"), free_column(docs, "lang_score")
    return docs.withColumn(held, found).select(*[f"`{c}`" for c in docs.columns], F.col(held)["lang"].alias(pred), F.col(held)["score"].alias(score))


def held_out(doc_id: int) -> bool:
    return binascii.crc32(str(doc_id).encode()) % 5 == 0


def language_table(docs: DataFrame) -> DataFrame:
    """doc_id, held_out, lang_pred, score."""
    net = train_network(docs)
    found = identify_languages(docs.select("doc_id", "text"), net)
    return found.select("doc_id", F.coalesce(~training_fold(F.col("doc_id")), F.lit(True)).alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))


#: The pipeline drops texts without letters, and those that score less than this share of held-out documents does.
LOST_SHARE = 0.01


def least_of_right(found: DataFrame, pred: str, score: str, share: float = LOST_SHARE) -> float | None:
    """The exact ``share`` quantile of the scores of all held-out labelled documents that are predicted right; None without one.

    Scores have six places, so the counts that the quantile is read from do not grow with the documents.
    """
    right = ~training_fold(F.col("doc_id")) & F.col("text").isNotNull() & (F.col(f"`{pred}`") == F.col("lang"))
    return found.where(right).agg(F.percentile(F.col(f"`{score}`"), share)).first()[0]


def least_score(docs: DataFrame, net: ByteNetwork, share: float = LOST_SHARE) -> float:
    """``least_of_right`` of a network's predictions; the middle between the scores of a guess and of certainty if nothing is right."""
    found = identify_languages(docs.select("doc_id", "text", "lang"), net)
    least = least_of_right(found, *found.columns[-2:], share)
    return (1 + 1 / len(net.langs)) / 2 if least is None else least


def keep_identified(docs: DataFrame, least: float | None = None) -> DataFrame:
    """The documents whose language is known with a score of ``least`` or more (``least_score`` if not given); all columns as they were."""
    net = train_network(docs)
    found = identify_languages(docs, net)
    pred, score = found.columns[-2:]
    bound = least
    if least is None:  # predictions are written once: the bound and the documents are read from them
        found = materialise(found, "languages")
        bound = least_of_right(found, pred, score)
        bound = (1 + 1 / len(net.langs)) / 2 if bound is None else bound
    return found.where((F.col(pred) != UNKNOWN) & (F.col(score) >= bound)).select(*[f"`{c}`" for c in docs.columns])
