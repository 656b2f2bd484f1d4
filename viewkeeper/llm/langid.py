"""Language identification by a bidirectional gated recurrent network over bytes.

The network reads a text's bytes in both directions, white space and all, and labels every position. A
document's probabilities are the mean over all its positions. Texts longer than a window are read in windows of `CORE` bytes,
each with up to `CONTEXT` bytes more at either end that only set the states; windows are cut at the ends of characters, and
each position is labelled by one window. So a label can depend on words before and behind, and a task's memory does not grow with a text.

It is trained in numpy by backpropagation through time on the driver, from a bounded sample: of each language the `PER_LANG`
labelled rows that come first by a hash of doc_id, with their whole texts. Each of the `STEPS` steps of training takes a batch of
windows of `TRAINED` bytes, drawn evenly from everything that the sample's rows of each language say. The sample only bounds what is
learned from; all rows and whole texts are predicted.

Defined cases: null text, or one without a letter, is `und` with score 0; without any labelled row all
are; ties go to the language first in order; a null doc_id is neither held out nor learned from; repeated rows give
repeated results, and are learned from once; an empty table gives an empty result; other columns are ignored by `identify`,
and `accepted` returns them as they are, whatever their names.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import text_of

PER_LANG = 192
HIDDEN, CORE, CONTEXT, TRAINED = 12, 512, 32, 32
STEPS, BATCH, RATE = 320, 192, 0.02
#: Windows that go through the network together.
TOGETHER = 1024
#: Characters of texts that a task turns into windows at a time.
CHARACTERS = 3_000_000
LEAST_SCORE = 0.35
#: The byte that stands behind the end of shorter windows.
PAD = 256
_LETTER = re.compile(r"[^\W\d_]")


class ByteGru:
    """Two gated recurrent layers, one for each direction, and a softmax over their states at each byte."""

    def __init__(self, classes: int, hidden: int = HIDDEN, seed: int = 7):
        import numpy as np

        r = np.random.default_rng(seed)
        f = lambda *s, by: (r.standard_normal(s) * by).astype(np.float32)
        self.hidden, self.classes = hidden, classes
        self.p = {}
        for d in "fb":
            self.p["x" + d] = f(PAD + 1, 3 * hidden, by=0.3)  # input to update, reset and candidate
            self.p["u" + d] = f(hidden, 2 * hidden, by=hidden**-0.5)
            self.p["n" + d] = f(hidden, hidden, by=hidden**-0.5)
            self.p["o" + d] = f(hidden, classes, by=hidden**-0.5)
        self.p["c"] = np.zeros(classes, np.float32)

    def _run(self, x, d: str, each) -> None:
        """Read x (windows by bytes), calling each(t, what came before, update, reset, candidate, state)."""
        import numpy as np

        h, p = self.hidden, self.p
        state = np.zeros((len(x), h), p["c"].dtype)
        for t in range(x.shape[1]):
            given = p["x" + d][x[:, t]]
            gates = state @ p["u" + d]
            gates += given[:, : 2 * h]
            gates *= 0.5
            np.tanh(gates, out=gates)
            gates *= 0.5
            gates += 0.5
            z, r = gates[:, :h], gates[:, h:]
            n = (r * state) @ p["n" + d]
            n += given[:, 2 * h :]
            np.tanh(n, out=n)
            new = n - state
            new *= z
            new += state
            each(t, state, z, r, n, new)
            state = new

    def _add_logits(self, x, lengths, d: str, out) -> None:
        """Read x in one direction and add each byte's logits to out (bytes, classes, windows). The steps are those of _run in memory
        that is used again, with each gate by itself and halved weights in place of halved sums, which is the same; a window that
        is read from its end starts there, without a state."""
        import numpy as np

        h, p, (count, size) = self.hidden, self.p, x.shape
        given = np.array([p["x" + d][:, i * h : (i + 1) * h] * w for i, w in enumerate((0.5, 0.5, 1))], p["c"].dtype)
        held = np.array([p["u" + d][:, i * h : (i + 1) * h] * 0.5 for i in range(2)], p["c"].dtype)
        bytes_at, last = np.ascontiguousarray(x.T, np.intp), int(lengths.min(initial=size))
        outputs = np.ascontiguousarray(p["o" + d].T)
        state, n, add = (np.zeros((count, h), p["c"].dtype) for _ in range(3))
        gates, logits = np.empty((2, count, h), p["c"].dtype), np.empty(out.shape[1:], p["c"].dtype)
        z, r = gates
        for t in range(size) if d == "f" else range(size - 1, -1, -1):
            np.matmul(state, held, out=gates)
            for gate, table in zip(gates, given):  # noqa: B905  the third is the candidate's
                gate += table.take(bytes_at[t], 0, add, "clip")
            np.tanh(gates, out=gates)
            gates *= 0.5
            gates += 0.5
            r *= state
            np.matmul(r, p["n" + d], out=n)
            n += given[2].take(bytes_at[t], 0, add, "clip")
            np.tanh(n, out=n)
            n -= state
            n *= z
            state += n
            if d == "b" and t >= last:
                state[lengths <= t] = 0
            out[t] += np.matmul(outputs, state.T, out=logits)

    def label(self, x, lengths):
        """Probabilities (bytes, windows, classes) of windows x of these lengths; those behind a window's end mean nothing."""
        import numpy as np

        out = np.zeros((x.shape[1], self.classes, len(x)), self.p["c"].dtype)
        for d in "fb":
            self._add_logits(x, lengths, d, out)
        return self._softmax(out.transpose(0, 2, 1))

    def _softmax(self, out):
        import numpy as np

        out += self.p["c"]
        out -= out.max(2, keepdims=True)
        np.exp(out, out=out)
        out /= out.sum(2, keepdims=True)
        return out

    def gradients(self, x, lengths, y):
        """Mean loss over all bytes of windows of classes y, and its gradients, by backpropagation through time."""
        import numpy as np

        h, p = self.hidden, self.p
        g = {k: np.zeros_like(v) for k, v in p.items()}
        kept: dict[str, list] = {"f": [], "b": []}
        backwards, at = turned(x, lengths)
        reads = {"f": x, "b": backwards}
        for d in "fb":
            self._run(reads[d], d, lambda t, *step: kept[d].append(step))  # noqa: B023
        logits = {d: np.stack([step[4] @ p["o" + d] for step in kept[d]]) for d in "fb"}
        probs = self._softmax(logits["f"] + np.take_along_axis(logits["b"], at.T[:, :, None], 0))
        there = (np.arange(x.shape[1])[:, None] < lengths[None, :])[:, :, None]
        size = int(lengths.sum())
        picked = np.take_along_axis(probs, np.asarray(y)[None, :, None], 2)
        loss = -(np.log(np.maximum(picked, 1e-9)) * there).sum() / size
        off = probs
        off[:, np.arange(len(x)), y] -= 1
        off = off * there / size
        g["c"] = off.sum((0, 1))
        for d in "fb":
            own = off if d == "f" else np.take_along_axis(off, at.T[:, :, None], 0) * there
            back = np.zeros((len(x), h), p["c"].dtype)
            for t in range(x.shape[1] - 1, -1, -1):
                old, z, r, n, new = kept[d][t]
                g["o" + d] += new.T @ own[t]
                back = back + own[t] @ p["o" + d].T
                dn = back * z * (1 - n * n)
                dreset = dn @ p["n" + d].T
                gates = np.concatenate([back * (n - old) * z * (1 - z), dreset * old * r * (1 - r)], 1)
                g["n" + d] += (r * old).T @ dn
                g["u" + d] += old.T @ gates
                hot = np.zeros((len(x), PAD + 1), p["c"].dtype)
                hot[np.arange(len(x)), reads[d][:, t]] = 1
                g["x" + d] += hot.T @ np.concatenate([gates, dn], 1)
                back = back * (1 - z) + dreset * r + gates @ p["u" + d].T
        return loss, g

    def train(self, windows: list[bytes], labels, steps: int = STEPS, batch: int = BATCH, rate: float = RATE, seed: int = 7) -> list[float]:
        """Adam over batches of windows, drawn anew for each step with every class alike; the losses of the steps."""
        import numpy as np

        r = np.random.default_rng(seed)
        labels = np.asarray(labels)
        own = [np.flatnonzero(labels == c) for c in range(self.classes)]
        m, v = ({k: np.zeros_like(a) for k, a in self.p.items()} for _ in "mv")
        losses = []
        for step in range(1, steps + 1):
            drawn = np.concatenate([r.choice(o, -(-batch // len(own))) for o in own if len(o)])
            x, lengths = padded([windows[i] for i in drawn])
            loss, g = self.gradients(x, lengths, labels[drawn])
            losses.append(float(loss))
            now = rate * (1 - 0.9 * step / steps)
            for key in self.p:
                m[key] += 0.1 * (g[key] - m[key])
                v[key] += 0.01 * (g[key] ** 2 - v[key])
                self.p[key] -= (now * (m[key] / (1 - 0.9**step)) / (np.sqrt(v[key] / (1 - 0.99**step)) + 1e-8)).astype(np.float32)
        return losses


def padded(windows: list[bytes]):
    """Windows as an array of bytes, PAD behind the shorter ones, and their lengths."""
    import numpy as np

    lengths = np.fromiter(map(len, windows), np.intp, len(windows))
    x = np.full((len(windows), int(lengths.max(initial=0))), PAD, np.int16)
    x[np.arange(x.shape[1]) < lengths[:, None]] = np.frombuffer(b"".join(windows), np.uint8)
    return x, lengths


def turned(x, lengths):
    """Each window from its end to its start, and where each position went."""
    import numpy as np

    at = lengths[:, None] - 1 - np.arange(x.shape[1])[None, :]
    inside = at >= 0
    at = np.where(inside, at, 0)
    return np.where(inside, np.take_along_axis(x, at, 1), PAD), at


def cuts(data: bytes, size: int) -> list[int]:
    """Places that cut a text in parts of about `size` bytes, never inside a character; the first is 0 and the last its end."""
    parts = max(1, -(-len(data) // size))
    out = [whole_character(data, len(data) * i // parts) for i in range(parts)]
    return [*out, len(data)]


def whole_character(data: bytes, at: int) -> int:
    """The start of the character that a place is in."""
    while 0 < at < len(data) and data[at] & 0xC0 == 0x80:
        at -= 1
    return at


def windows(data: bytes, core: int = CORE, context: int = CONTEXT) -> list[tuple[int, int, int, int]]:
    """(start, start of the labelled part, its end, end) of each window of a text; the labelled parts follow each other."""
    edges = cuts(data, core)
    return [(whole_character(data, max(0, a - context)), a, b, whole_character(data, min(len(data), b + context))) for a, b in zip(edges, edges[1:])]  # noqa: B905


def labelled(model: ByteGru, texts: list[bytes], together: int = TOGETHER) -> Iterator:
    """(which texts, from where in them, probabilities (bytes, windows, classes), which of these are labels) of batches of windows of like length."""
    import numpy as np

    every = [(i, *w) for i, data in enumerate(texts) for w in windows(data)]
    every.sort(key=lambda w: w[4] - w[1])
    for k in range(0, len(every), together):
        some = every[k : k + together]
        x, lengths = padded([texts[i][a:z] for i, a, _, _, z in some])
        place, start, first, last = (np.fromiter((w[j] for w in some), np.intp, len(some)) for j in (0, 1, 2, 3))
        at = np.arange(x.shape[1])[:, None] + start[None, :]
        yield place, start, model.label(x, lengths), (at >= first) & (at < last)


def read(model: ByteGru, texts: list[bytes]):
    """Pooled probabilities of each text: the mean over all its bytes."""
    import numpy as np

    out = np.zeros((len(texts), model.classes))
    for place, _, probs, own in labelled(model, texts):
        np.add.at(out, place, np.einsum("twc,tw->wc", probs, own.astype(probs.dtype)).astype(float))
    return out / np.maximum(out.sum(1, keepdims=True), 1e-300)


def label_bytes(model: ByteGru, langs: list[str], text: str) -> list[tuple[int, str]]:
    """The language of every byte: (place in the text's UTF-8 bytes, language)."""
    import numpy as np

    out: list[tuple[int, str]] = []
    for _, start, probs, own in labelled(model, [text.encode()]):
        best = probs.argmax(2)
        out += [(int(t + start[w]), langs[int(best[t, w])]) for t, w in np.argwhere(own)]
    return sorted(out)


def third(doc_id: str = "doc_id") -> Column:
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3


def fit(docs: DataFrame, per_lang: int = PER_LANG, steps: int = STEPS, batch: int = BATCH) -> tuple[ByteGru | None, list[str]]:
    """The network and its languages, from rows whose third is not 1."""
    learnable = docs.where(F.col("lang").isNotNull() & (third() != 1)).select(F.col("lang").alias("lang"), F.col("doc_id").cast("long").alias("id"), text_of().alias("text"), F.xxhash64("doc_id").alias("h"))
    order = Window.partitionBy("lang").orderBy("h", "id", "th")
    marks = learnable.select("lang", "h", "id", F.xxhash64("text").alias("th")).withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= 2 * per_lang).drop("nth")
    marks = [tuple(r) for r in marks.collect()]  # at most twice per_lang rows of each language
    chosen: dict[str, list] = {}
    for lang, h, i, th in sorted(set(marks), key=lambda r: (r[0], r[1], r[2], r[3])):
        own = chosen.setdefault(lang, [])
        if len(own) < per_lang:
            own.append((lang, i, th))
    rows = [r for own in chosen.values() for r in own]
    if not rows:
        return None, []
    wanted = docs.sparkSession.createDataFrame(rows, "lang string, id long, th long")
    sample = learnable.withColumn("th", F.xxhash64("text")).join(F.broadcast(wanted), ["lang", "id", "th"])
    # Windows of the whole texts, each with the same chance, so that a language gives about as many as the training draws.
    bytes_of = {r["lang"]: r["n"] for r in sample.groupBy("lang").agg(F.sum(F.octet_length("text")).alias("n")).collect()}
    want = 2 * steps * batch // len(chosen)
    chance = {lang: min(1.0, want * TRAINED / max(1, n)) for lang, n in bytes_of.items()}

    def some_windows(batches: Iterator) -> Iterator:
        import pyarrow as pa
        import xxhash

        for b in batches:
            found = []
            for lang, i, text in zip(b.column(0), b.column(1), b.column(2), strict=True):
                data, least = text.as_py().encode(), chance[lang.as_py()] * 2**64
                edges = cuts(data, TRAINED)
                found.append([data[a:z] for a, z in zip(edges, edges[1:]) if z > a and xxhash.xxh64_intdigest(f"{i.as_py()}:{a}") < least])  # noqa: B905
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(found, pa.list_(pa.binary()))], ["lang", "id", "windows"])

    got = sample.select("lang", "id", "text").mapInArrow(some_windows, "lang string, id long, windows array<binary>").dropDuplicates(["lang", "id", "windows"]).collect()
    pairs = sorted((r["lang"], r["id"], [bytes(w) for w in r["windows"]]) for r in got)
    langs = sorted({lang for lang, _, own in pairs if own})
    if not langs:
        return None, []
    number = {lang: i for i, lang in enumerate(langs)}
    model = ByteGru(len(langs))
    model.train([w for _, _, own in pairs for w in own], [number[lang] for lang, _, own in pairs for _ in own], steps, batch)
    return model, langs


def _best(model: ByteGru | None, langs: list[str], texts) -> tuple[list[str], list[float]]:
    """Language and score of each text of an Arrow column; null counts as empty."""
    names, scores = ["und"] * len(texts), [0.0] * len(texts)
    held: list[tuple[int, bytes]] = []
    size = 0
    for i, text in enumerate(texts):
        text = text.as_py() or ""
        if model and _LETTER.search(text):
            held.append((i, text.encode()))
            size += len(text)
        if held and (size >= CHARACTERS or i + 1 == len(texts)):
            for (j, _), row in zip(held, read(model, [t for _, t in held]), strict=True):
                best = int(row.argmax())
                names[j], scores[j] = langs[best], min(1.0, float(row[best]))
            held, size = [], 0
    return names, scores


def predict(docs: DataFrame, model: ByteGru | None, langs: list[str]) -> DataFrame:
    """doc_id, held_out, lang_pred, score of every row."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            names, scores = _best(model, langs, batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text", F.coalesce(third() == 1, F.lit(False)).alias("held_out"))
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def identify(docs: DataFrame) -> DataFrame:
    return predict(docs, *fit(docs))


def accepted(docs: DataFrame, least: float = LEAST_SCORE) -> DataFrame:
    """The rows of docs in a language that the network knows, with all their columns: no row without letters, nor one that is as like the
    other languages. Each row is judged by itself in the pass that reads it, so nothing is shuffled, and rows that share a doc_id
    or have none do not decide for each other. Empty tables give empty results."""
    model, langs = fit(docs)
    at = docs.columns.index("text")

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            names, scores = _best(model, langs, batch.column(at))
            yield batch.filter(pa.array([n != "und" and s >= least for n, s in zip(names, scores, strict=True)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
