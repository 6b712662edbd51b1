"""Language ID by a byte convolutional network in numpy.

Bytes are embedded, filters of several widths slide over windows of a fixed length, each
filter keeps its maximum, and a softmax layer gives the language of the window. A text
is cut into windows that overlap by the widest filter less one; all windows of the whole
text vote with the logarithm of their probabilities, weighted by their bytes.

Training takes at most ``per_language`` texts of each language (those with the smallest hash
of their id) and at most ``windows`` windows of each; the bound is a parameter. The model is a few
kilobytes and goes to the tasks inside the function.

Defined results: null texts and texts without a letter are ``und`` with score 0; with no language to
learn every text is ``und``. Only ASCII letters are lower-cased. Repeated rows keep their rows.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from laxfield.llm.common import lean, local_frame, smallest_hashes

WINDOW, WIDTHS, FILTERS, EMBED = 256, (2, 3, 4), 8, 8
PER_LANGUAGE, PER_TEXT = 800, 6
UNKNOWN = "und"
#: ``keep_identified`` rejects texts of so many characters or more whose score is below this one. Shorter texts say too little either way.
LEAST_SCORE, SURE_FROM = 0.5, 64
_LETTER = re.compile(r"[^\W\d_]").search


def windows(raw: bytes, size: int = WINDOW) -> tuple[np.ndarray, np.ndarray]:
    """Zero-padded windows (n, size) of the whole text and the bytes that each adds."""
    step, n = size - max(WIDTHS) + 1, len(raw)
    count = 1 + max(0, -(-(n - size) // step))
    flat = np.zeros((count - 1) * step + size, np.uint8)
    flat[:n] = np.frombuffer(raw, np.uint8)
    view = np.lib.stride_tricks.sliding_window_view(flat, size)[::step]
    return view, np.minimum(size, n - step * np.arange(count)).astype(np.float32)


class ByteCNN:
    def __init__(self, languages: list[str], seed: int = 7):
        rng = np.random.default_rng(seed)
        self.languages = languages
        self.table = rng.normal(0, 0.5, (256, EMBED)).astype(np.float32)
        self.table[0] = 0
        self.filters = [rng.normal(0, (2 / (w * EMBED)) ** 0.5, (w * EMBED, FILTERS)).astype(np.float32) for w in WIDTHS]
        self.shift = np.zeros(FILTERS * len(WIDTHS), np.float32)
        self.out = rng.normal(0, 0.3, (FILTERS * len(WIDTHS), len(languages))).astype(np.float32)
        self.bias = np.zeros(len(languages), np.float32)

    def _kernel(self) -> np.ndarray:
        """All filters as one matrix over the widest span."""
        whole = np.zeros((max(WIDTHS) * EMBED, FILTERS * len(WIDTHS)), np.float32)
        for k, (w, f) in enumerate(zip(WIDTHS, self.filters)):
            whole[: w * EMBED, k * FILTERS : (k + 1) * FILTERS] = f
        return whole

    def _spans(self, x: np.ndarray) -> np.ndarray:
        """(n * positions, widest * EMBED): the embedded bytes from each position on."""
        wide = max(WIDTHS)
        padded = np.zeros((len(x), x.shape[1] + wide - 1), np.uint8)
        padded[:, : x.shape[1]] = x
        flat = self.table[padded]
        view = np.lib.stride_tricks.sliding_window_view(flat.reshape(len(x), -1), wide * EMBED, axis=1)[:, ::EMBED]
        return view.reshape(-1, wide * EMBED)

    def _features(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        reply = (self._spans(x) @ self._kernel()).reshape(len(x), x.shape[1], -1)
        return reply, np.maximum(reply.max(1) + self.shift, 0)

    def log_probabilities(self, x: np.ndarray, at_once: int = 128) -> np.ndarray:
        found = []
        for k in range(0, len(x), at_once):
            z = self._features(x[k : k + at_once])[1] @ self.out + self.bias
            z -= z.max(1, keepdims=True)
            found.append(z - np.log(np.exp(z).sum(1, keepdims=True)))
        return np.concatenate(found) if found else np.zeros((0, len(self.languages)), np.float32)

    def fit(self, x: np.ndarray, y: np.ndarray, steps: int = 500, batch: int = 64, rate: float = 0.01, seed: int = 8) -> ByteCNN:
        rng = np.random.default_rng(seed)
        weights = [self.table, *self.filters, self.shift, self.out, self.bias]
        m, v = [np.zeros_like(w) for w in weights], [np.zeros_like(w) for w in weights]
        share = np.bincount(y, minlength=len(self.languages)).astype(float)
        chance = (1 / share[y]) / (1 / share[y]).sum()  # languages are drawn alike
        wide = max(WIDTHS)
        for step in range(1, steps + 1):
            pick = rng.choice(len(x), min(batch, len(x)), p=chance)
            xb, yb = x[pick].copy(), y[pick]
            for row in range(0, len(xb), 2):  # half of the windows shortened, as short texts are
                xb[row, rng.integers(8, xb.shape[1]) :] = 0
            reply, f = self._features(xb)
            z = f @ self.out + self.bias
            p = np.exp(z - z.max(1, keepdims=True))
            p /= p.sum(1, keepdims=True)
            dz = p
            dz[np.arange(len(yb)), yb] -= 1
            dz /= len(yb)
            df = (dz @ self.out.T) * (f > 0)
            at = reply.argmax(1)
            n, k = np.arange(len(xb))[:, None], np.arange(f.shape[1])
            padded = np.zeros((len(xb), xb.shape[1] + wide - 1), np.uint8)
            padded[:, : xb.shape[1]] = xb
            seen = padded[n[:, :, None], at[:, :, None] + np.arange(wide)]
            d_table, d_filters = np.zeros_like(self.table), []
            kernel = self._kernel()
            d_whole = np.einsum("nk,nkwe->wek", df, self.table[seen]).reshape(wide * EMBED, -1)
            for j, w in enumerate(WIDTHS):
                d_filters.append(d_whole[: w * EMBED, j * FILTERS : (j + 1) * FILTERS])
            back = df[:, :, None, None] * kernel.T.reshape(1, len(k), wide, EMBED)
            np.add.at(d_table, seen.ravel(), back.reshape(-1, EMBED))
            d_table[0] = 0
            for j, (w, g) in enumerate(zip(weights, [d_table, *d_filters, df.sum(0), f.T @ dz, dz.sum(0)])):
                m[j] = 0.9 * m[j] + 0.1 * g
                v[j] = 0.99 * v[j] + 0.01 * g * g
                w -= rate * (1 - 0.9 * step / steps) * (m[j] / (1 - 0.9**step)) / (np.sqrt(v[j] / (1 - 0.99**step)) + 1e-7)
        return self

    def predict(self, texts: list[str | None], at_once: int = 4096) -> list[tuple[str, float]]:
        """Language and score of whole texts."""
        total = np.zeros((len(texts), len(self.languages)))
        waiting: list[tuple[int, np.ndarray, np.ndarray]] = []

        def flush():
            if waiting:
                logs = self.log_probabilities(np.concatenate([w[1] for w in waiting]))
                weight = np.concatenate([w[2] for w in waiting])
                owner = np.repeat([w[0] for w in waiting], [len(w[1]) for w in waiting])
                np.add.at(total, owner, logs * weight[:, None])
                waiting.clear()

        size, held = np.zeros(len(texts)), 0
        known = [bool(t) and bool(_LETTER(t)) and bool(self.languages) for t in texts]
        for k, t in enumerate(texts):
            if known[k]:
                raw = t.encode("utf-8", "replace").lower()
                view, weight = windows(raw)
                size[k] = weight.sum()
                for a in range(0, len(view), at_once):
                    waiting.append((k, view[a : a + at_once], weight[a : a + at_once]))
                    held += len(waiting[-1][1])
                    if held >= at_once:
                        flush()
                        held = 0
        flush()
        out = []
        for k in range(len(texts)):
            if not known[k]:
                out.append((UNKNOWN, 0.0))
                continue
            z = total[k] / size[k]
            p = np.exp(z - z.max())
            best = int(p.argmax())
            out.append((self.languages[best], float(p[best] / p.sum())))
        return out


def held_out_share(id_col: Column, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``."""
    return F.pmod(F.crc32(F.coalesce(id_col.cast("string"), F.lit("")).cast("binary")), F.lit(parts))


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", learn: Column | None = None, per_language: int = PER_LANGUAGE, per_text: int = PER_TEXT) -> ByteCNN:
    """Fits on at most ``per_language`` texts a language and ``per_text`` windows a text."""
    learn = F.lit(True) if learn is None else learn
    labelled = docs.filter(learn & F.col(lang_col).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("_id"), F.col(lang_col).alias("_lang"))
    chosen = local_frame(docs.sparkSession, smallest_hashes(labelled, "_lang", per_language), labelled.schema)
    texts = docs.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text"), F.col(lang_col).alias("_lang")).join(F.broadcast(chosen), ["_id", "_lang"])

    def cut_windows(batches):
        for batch in batches:
            out = []
            for i, lang, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist()):
                if text and _LETTER(text):
                    view, _ = windows(text.encode("utf-8", "replace").lower())
                    for k in np.unique(np.linspace(0, len(view) - 1, per_text).astype(int)):
                        out.append((i, lang, view[k].tobytes()))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), (pa.int64(), pa.string(), pa.binary()))], names=["_id", "_lang", "_window"])

    rows = texts.select(F.col("_id").cast("long").alias("_id"), "_lang", "_text").mapInArrow(lean(cut_windows), "_id long, _lang string, _window binary").collect()
    rows.sort(key=lambda r: (r["_id"], r["_window"]))
    languages = sorted({r["_lang"] for r in rows})
    model = ByteCNN(languages)
    if rows:
        x = np.frombuffer(b"".join(bytes(r["_window"]) for r in rows), np.uint8).reshape(len(rows), -1)
        model.fit(x, np.array([languages.index(r["_lang"]) for r in rows]))
    return model


def identify(docs: DataFrame, model: ByteCNN, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred, score of every row."""

    def run(batches):
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                found = model.predict(part.column(1).to_pylist())
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([f[0] for f in found], pa.string()), pa.array([f[1] for f in found], pa.float64())], names=["doc_id", "lang_pred", "score"])

    slim = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("_text"))
    return slim.mapInArrow(lean(run), "doc_id long, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: ByteCNN, id_col: str = "doc_id", text_col: str = "text", least: float = LEAST_SCORE, sure_from: int = SURE_FROM) -> DataFrame:
    """Rows of ``docs`` whose language the network can tell; columns unchanged. The text passes through one task, without a join.

    Gone are texts without a letter and, from ``sure_from`` characters on, those whose best language has a score below ``least``.
    """
    schema = docs.schema

    def run(batches):
        for batch in batches:
            at = batch.schema.get_field_index(text_col)
            for start in range(0, batch.num_rows, 256):
                part = batch.slice(start, 256)
                texts = part.column(at).to_pylist()
                found = zip(texts, model.predict(texts))
                yield part.filter(pa.array([lang != UNKNOWN and (sure >= least or len(t) < sure_from) for t, (lang, sure) in found], pa.bool_()))

    return docs.mapInArrow(lean(run), schema)
