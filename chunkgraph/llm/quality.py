"""Quality and toxicity by co-training of two views, in calibrated combination.

The content view sees the text: which words it holds, how they repeat, its lines and character classes. The metadata
view sees what stands beside the text: source, language and recorded length. For each of the two questions (good
quality? toxic?) both views start from the labelled sample. In every round each view scores all documents without a
label, and those that it is surest of, beyond ``CONFIDENT`` by its own calibration, get its answer as pseudo-label for
the other view: their gradients are summed over the whole corpus, and the other view takes one quasi-Newton step on
them and the labelled sample together. A step that makes the held-out answers worse is not taken. One part of the
labelled sample that is never trained on calibrates each view (Platt scaling), another the weights of their combination.
The models then score every document.

Fitting uses at most ``LABELLED`` labelled documents, the first by hash of their ids; the bound is a parameter.
Everything else covers all rows. A question with fewer than ``LEAST`` labelled documents, or fewer than ``LEAST_EACH``
of one answer, is answered by the share of that answer in the labels, and rejects nothing: there is no evidence to
reject by. Null text is the empty text, a very long one is one row in memory; missing or null metadata is a value of
its own; repeated rows are scored each; labels that contradict each other count as the worse; extra columns are ignored
by ``score`` and kept by ``keep_good``; an empty table gives no rows.
"""

from __future__ import annotations

import operator
import uuid
import zlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from chunkgraph.llm._common import CACHES, binaries, bounded, claim, slices

LABELLED = 6000
LEAST, LEAST_EACH = 40, 8
ROUNDS = 2
CONFIDENT = 0.98
WORDS = 600
#: Classes that sources and languages are hashed into.
SOURCES, LANGS = 256, 32
#: Weight of all pseudo-labels together, where that of the labelled sample is 1.
PSEUDO = 0.5
RIDGE = 1e-3
VIEWS = ("content", "metadata")
#: Lengths in bytes of the word beginnings that count as features beside the words.
STEMS = (4, 5, 6, 7)
HOLD_OUT = 0.3

SCORE_SCHEMA = "doc_id long, p_quality double, p_toxic double, keep boolean"

# ASCII by class. Letters are folded, all other ASCII but digits separates words.
FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 97 <= c <= 122 or 48 <= c <= 57 or c >= 128 else 32 for c in range(256))
UPPER, DIGITS = bytes(range(65, 91)), bytes(range(48, 58))
STOPS, SYMBOLS = b".,;:!?'\"()-", bytes(c for c in range(33, 127) if not chr(c).isalnum() and c not in b".,;:!?'\"()-")


def words_of(text: bytes) -> list[bytes]:
    return text.translate(FOLD).split()


def features(words) -> set[bytes]:
    """Words, and beginnings of longer words (marked by a hyphen): inflected and compound forms share these."""
    held = set(words)
    return held.union(*({w[:k] + b"-" for w in held if len(w) > k} for k in STEMS))


def content_measures(text: bytes, words: list[bytes], distinct: int) -> list[float]:
    """How words repeat and what they are made of; lines and character classes."""
    n, size, lines = max(1, len(words)), max(1, len(text)), text.split(b"\n")
    count = lambda chars: len(text) - len(text.translate(None, chars))
    stops, symbols = count(STOPS), count(SYMBOLS)
    return [
        distinct / n**0.8,
        sum(map(operator.eq, words, words[1:])) / n,
        len(text) / n / 10,
        symbols / n,
        stops / n,
        len(lines) / size * 100,
        len(set(lines)) / len(lines),
        count(UPPER) / size * 10,
        count(DIGITS) / size * 10,
        stops / size * 10,
        symbols / size * 10,
        text.count(b" ") / size,
    ]


def metadata_measures(n_chars: int | None) -> list[float]:
    """Recorded length, and whether there is any."""
    import math

    return [math.log1p(max(0, n_chars or 0)), float(n_chars is None)]


def classes(source: str, lang: str) -> tuple[int, int]:
    """Columns of the metadata view that a source and a language set."""
    return zlib.crc32(source.encode("utf-8", "surrogatepass")) % SOURCES, SOURCES + zlib.crc32(lang.encode("utf-8", "surrogatepass")) % LANGS


def _binned(value: float) -> list[float]:
    """A measure and bends of it, so that a linear model can follow a threshold."""
    v = min(max(value, -10.0), 30.0)
    return [v, v**0.5 if v > 0 else 0.0, float(v > 0.02), float(v > 0.1), float(v > 0.5)]


def _dense(values: list[float]) -> list[float]:
    return [x for v in values for x in _binned(v)]


def sigmoid(z):
    import numpy as np

    return 1 / (1 + np.exp(-np.clip(z, -40, 40)))


def fit_logistic(x, y, weight, ridge: float = RIDGE, steps: int = 120):
    """Weights and intercept of a logistic model, by accelerated gradient steps on standardised columns."""
    import numpy as np

    mean, scale = x.mean(0), x.std(0)
    scale[scale < 1e-6] = np.inf
    z = ((x - mean) / scale).astype(np.float32)
    total, w, b = weight.sum(), np.zeros(z.shape[1], np.float32), 0.0
    # the largest eigenvalue bounds the step
    v = np.ones(z.shape[1], np.float32)
    for _ in range(8):
        v = z.T @ ((weight / total) * (z @ v))
        size = float(np.linalg.norm(v)) or 1.0
        v /= size
    rate, w_old, b_old = 1 / (0.25 * size * 1.2 + 0.25 + ridge), w, b
    for k in range(steps):
        m = k / (k + 3)
        u, c = w + m * (w - w_old), b + m * (b - b_old)
        g = (weight / total) * (sigmoid(z @ u + c) - y)
        w_old, b_old = w, b
        w, b = u - rate * (z.T @ g + ridge * u), c - rate * float(g.sum())
    out = w / scale
    return out.astype(np.float64), float(b - (mean * out).sum())


def platt(scores, y, steps: int = 60):
    """Weights (one per column) and intercept that turn scores into log-odds; Newton steps with a little shrinkage."""
    import numpy as np

    x = np.column_stack([scores, np.ones(len(y))])
    theta = np.zeros(x.shape[1])
    # targets short of 0 and 1 keep separable samples finite
    n1, n0 = y.sum(), len(y) - y.sum()
    target = np.where(y > 0.5, (n1 + 1) / (n1 + 2), 1 / (n0 + 2))
    for _ in range(steps):
        p = sigmoid(x @ theta)
        h = (x * (p * (1 - p))[:, None]).T @ x + 1e-3 * np.eye(x.shape[1])
        step = np.linalg.solve(h, x.T @ (p - target) + 1e-3 * theta)
        theta -= np.clip(step, -2, 2)
        if np.abs(step).max() < 1e-6:
            break
    return theta[:-1], theta[-1]


def choose_words(texts, y, most: int = WORDS) -> list[bytes]:
    """The features whose presence tells most about ``y`` (signed root of the likelihood ratio)."""
    import math
    from collections import Counter

    n1 = max(1, int(y.sum()))
    n0 = max(1, len(y) - n1)
    with_, without = Counter(), Counter()
    for words, v in zip(texts, y, strict=True):
        (with_ if v > 0.5 else without).update(words)

    def told(word: bytes) -> float:
        a, b = with_[word], without[word]
        pa, pb, p = a / n1, b / n0, (a + b) / (n1 + n0)
        part = lambda k, n, q: k * math.log(q / p) + (n - k) * math.log((1 - q) / (1 - p)) if 0 < q < 1 and p < 1 else k * math.log(1 / p) if q >= 1 else n * math.log(1 / (1 - p)) if p < 1 else 0.0
        return part(a, n1, pa) + part(b, n0, pb)

    often = [w for w in {*with_, *without} if with_[w] + without[w] >= 4]
    return sorted(often, key=lambda w: (-told(w), w))[:most]


def matrices(rows: list[dict], vocabulary: list[bytes]) -> dict:
    """Both views of labelled documents."""
    import numpy as np

    place, n = {w: k for k, w in enumerate(vocabulary)}, len(rows)
    content = np.zeros((n, len(vocabulary) + len(rows[0]["measures"])), np.float32)
    metadata = np.zeros((n, SOURCES + LANGS + len(rows[0]["metadata"])), np.float32)
    for i, r in enumerate(rows):
        content[i, [place[w] for w in features(r["words"]) if w in place]] = 1
        content[i, len(vocabulary) :] = r["measures"]
        metadata[i, list(classes(r["source"], r["lang"]))] = 1
        metadata[i, SOURCES + LANGS :] = r["metadata"]
    return {"content": content, "metadata": metadata}


class CoTraining:
    """The state of one question: the labelled sample on the driver and the models of both views."""

    def __init__(self, rows: list[dict], y, seed: int = 7):
        import numpy as np

        self.y = y = np.asarray(y, float)
        share = float((y.sum() + 1) / (len(y) + 2)) if len(y) else 0.5
        self.model = {"words": [], "views": None, "scaling": None, "mix": None, "share": float(y.mean()) if len(y) else share}
        if len(y) < LEAST or min(y.sum(), len(y) - y.sum()) < LEAST_EACH:
            return
        # every answer is dealt to training, calibration and combination in turn, by a fixed random order
        part = np.zeros(len(y), int)
        for answer in (0, 1):
            of = np.random.default_rng(seed).permutation(np.flatnonzero(y == answer))
            held = max(2, int(len(of) * HOLD_OUT / 2))
            part[of[:held]], part[of[held : 2 * held]] = 1, 2
        self.train, self.scale, self.blend = (part == k for k in range(3))
        words = choose_words((features(r["words"]) for r, t in zip(rows, self.train, strict=True) if t), y[self.train])
        self.x = matrices(rows, words)
        views = {v: fit_logistic(self.x[v][self.train], y[self.train], np.ones(self.train.sum())) for v in VIEWS}
        self.model |= {"words": words, "views": views}
        self.calibrate()

    def scores(self, view: str, at, weights=None):
        w, b = weights or self.model["views"][view]
        return self.x[view][at] @ w + b

    def calibrate(self) -> None:
        import numpy as np

        self.model["scaling"] = {v: platt(self.scores(v, self.scale)[:, None], self.y[self.scale]) for v in VIEWS}
        self.model["mix"] = platt(np.column_stack([self.scores(v, self.blend) for v in VIEWS]), self.y[self.blend])

    def loss(self, view: str, weights) -> float:
        """Mean loss of the calibrated answers on the sample that calibrates."""
        import numpy as np

        z, y = self.scores(view, self.scale, weights), self.y[self.scale]
        (a,), c = platt(z[:, None], y)
        p = np.clip(sigmoid(a * z + c), 1e-9, 1 - 1e-9)
        return float(-(y * np.log(p) + (1 - y) * np.log(1 - p)).mean())

    def step(self, view: str, gradient, n: float) -> bool:
        """One quasi-Newton step on the labelled sample and the summed gradient of ``n`` pseudo-labels; whether it was taken."""
        import numpy as np

        if not n:
            return False
        x, y = self.x[view][self.train].astype(np.float64), self.y[self.train]
        w, b = self.model["views"][view]
        x, theta = np.column_stack([x, np.ones(len(x))]), np.append(w, b)
        p, spread = sigmoid(x @ theta), RIDGE * x.var(0)
        own = x.T @ (p - y) / len(y) + spread * theta
        bend = (x * (p * (1 - p))[:, None]).T @ x / len(y) + np.diag(spread + 1e-6)
        move = np.linalg.solve((1 + PSEUDO) * bend, own + PSEUDO * np.asarray(gradient) / n)
        # columns that never vary in the labelled sample stay as they are, but for the intercept
        move[:-1][x[:, :-1].std(0) < 1e-6] = 0
        before = self.loss(view, (w, b))
        for part in (1.0, 0.5, 0.25):
            new = theta - part * move
            if self.loss(view, (new[:-1], float(new[-1]))) <= before:
                self.model["views"][view] = (new[:-1], float(new[-1]))
                return True
        return False


class Scorer:
    """Applies the models of both questions to documents."""

    def __init__(self, models: dict[str, dict]):
        self.models = models
        self.words, self.place = {}, {}
        for name, m in models.items():
            if m["mix"] is not None:
                n = len(m["words"])
                self.words[name] = dict(zip(m["words"], m["views"]["content"][0][:n].tolist(), strict=True))
                self.place[name] = dict(zip(m["words"], range(n), strict=True))
        self.rest = {name: (m["views"]["content"][0][len(m["words"]) :].tolist(), m["views"]["metadata"][0].tolist()) for name, m in models.items() if name in self.words}

    def views(self, row: dict) -> dict[str, tuple[float, float]]:
        """Scores of both views to each question that has a model."""
        held, out = row["features"], {}
        at = classes(row["source"], row["lang"])
        for name, own in self.words.items():
            m, (measures, beside) = self.models[name]["views"], self.rest[name]
            content = m["content"][1] + sum(map(own.__getitem__, own.keys() & held)) + sum(map(operator.mul, measures, row["measures"]))
            out[name] = content, m["metadata"][1] + beside[at[0]] + beside[at[1]] + sum(map(operator.mul, beside[SOURCES + LANGS :], row["metadata"]))
        return out

    def score(self, row: dict) -> dict[str, float]:
        import math

        out = {name: m["share"] for name, m in self.models.items()}
        for name, (content, beside) in self.views(row).items():
            (a, b), c = self.models[name]["mix"]
            out[name] = 1 / (1 + math.exp(-min(max(a * content + b * beside + c, -40.0), 40.0)))
        return out


class Pseudo:
    """Sums, over documents without a label, the gradients of each view on the answers that the other is sure of."""

    def __init__(self, models: dict[str, dict], confident: float = CONFIDENT):
        import math

        import numpy as np

        self.scorer, self.models, self.edge = Scorer(models), models, math.log(confident / (1 - confident))
        self.sums = {(q, v): np.zeros(len(models[q]["views"][v][0]) + 1) for q in self.scorer.words for v in VIEWS}
        self.count = dict.fromkeys(self.sums, 0)

    def add(self, row: dict) -> None:
        import math

        for q, both in self.scorer.views(row).items():
            for v, (mine, other) in zip(VIEWS, (both, both[::-1]), strict=True):
                (a,), c = self.models[q]["scaling"][VIEWS[1 - VIEWS.index(v)]]
                sure = a * other + c
                if abs(sure) <= self.edge:
                    continue
                g, total = 1 / (1 + math.exp(-min(max(mine, -40.0), 40.0))) - (sure > 0), self.sums[q, v]
                self.count[q, v] += 1
                if v == "content":
                    place = self.scorer.place[q]
                    total[[place[w] for w in place.keys() & row["features"]]] += g
                    total[len(place) : -1] += [g * x for x in row["measures"]]
                else:
                    total[list(classes(row["source"], row["lang"]))] += g
                    total[SOURCES + LANGS : -1] += [g * x for x in row["metadata"]]
                total[-1] += g


def row_of(text: bytes, source: str, lang: str, n_chars: int | None) -> dict:
    words = words_of(text)
    return {"features": features(words), "measures": _dense(content_measures(text, words, len(set(words)))), "metadata": _dense(metadata_measures(n_chars)), "source": source, "lang": lang}


def rows_of(batch):
    columns = (batch.column(c).to_pylist() for c in ("source", "lang", "n_chars"))
    for text, source, lang, n_chars in zip(binaries(batch.column("text")), *columns, strict=True):
        yield row_of(text, source, lang, n_chars)


def _prepared(docs: DataFrame) -> DataFrame:
    names = docs.columns
    text = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("")) if c in names else F.lit("")
    length = F.expr("try_cast(n_chars as bigint)") if "n_chars" in names else F.lit(None).cast("long")
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), text("source").alias("source"), text("lang").alias("lang"), length.alias("n_chars"))


def truth_of(labels: DataFrame) -> DataFrame:
    of = lambda agg, c: agg(F.col(c).cast("int")).alias(c)
    return labels.groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(of(F.min, "quality"), of(F.max, "toxic")).where("doc_id is not null and (quality is not null or toxic is not null)")


def examples(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED) -> list[dict]:
    """Labelled documents, as many as the parameter allows; features are made where the texts are."""
    have = docs.select(F.col("doc_id").cast("long").alias("doc_id")).distinct()
    some = have.join(truth_of(labels), "doc_id").orderBy(F.xxhash64("doc_id"), "doc_id").limit(labelled)
    # bounded by the parameter
    texts = _prepared(docs).join(F.broadcast(some), "doc_id")

    def run(batches):
        import pyarrow as pa

        for batch in slices(batches):
            out = {"words": [], "measures": [], "metadata": []}
            for text, n_chars in zip(binaries(batch.column("text")), batch.column("n_chars").to_pylist(), strict=True):
                words = words_of(text)
                held = set(words)
                out["words"].append(b" ".join(sorted(held)))
                out["measures"].append(_dense(content_measures(text, words, len(held))))
                out["metadata"].append(_dense(metadata_measures(n_chars)))
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("doc_id", "quality", "toxic", "source", "lang")), pa.array(out["words"], pa.binary()), pa.array(out["measures"], pa.list_(pa.float64())), pa.array(out["metadata"], pa.list_(pa.float64()))],
                ["doc_id", "quality", "toxic", "source", "lang", "words", "measures", "metadata"],
            )

    featured = texts.mapInArrow(run, "doc_id long, quality int, toxic int, source string, lang string, words binary, measures array<double>, metadata array<double>")
    seen: dict[bytes, bytes] = {}  # one object for each word
    return [r.asDict() | {"words": [seen.setdefault(w, w) for w in bytes(r["words"]).split()]} for r in featured.orderBy("doc_id", F.xxhash64("words")).toLocalIterator()]


def pseudo_gradients(docs: DataFrame, models: dict[str, dict]) -> dict[tuple[str, str], tuple[list[float], float]]:
    """For each question and view the gradient, summed over ``docs``, and the number of documents that gave it."""
    shared = docs.sparkSession.sparkContext.broadcast(models)

    def run(batches):
        import pyarrow as pa

        sums = Pseudo(shared.value)
        for batch in slices(batches):
            for row in rows_of(batch):
                sums.add(row)
        keys = [k for k, n in sums.count.items() if n]
        yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.string()), pa.array([[sums.count[k], *sums.sums[k].tolist()] for k in keys], pa.list_(pa.float64()))], ["question", "view", "g"])

    parts = docs.mapInArrow(run, "question string, view string, g array<double>").select("question", "view", F.posexplode("g").alias("at", "x"))
    out: dict[tuple[str, str], dict[int, float]] = {}
    # as many rows as the models have weights
    for r in parts.groupBy("question", "view", "at").agg(F.sum("x").alias("x")).toLocalIterator():
        out.setdefault((r["question"], r["view"]), {})[r["at"]] = r["x"]
    return {k: ([v[i] for i in range(1, len(v))], v[0]) for k, v in out.items()}


def fit(docs: DataFrame, labels: DataFrame, labelled: int = LABELLED, rounds: int = ROUNDS) -> dict[str, dict]:
    rows, states = examples(docs, labels, labelled), {}
    for name in ("quality", "toxic"):
        known = [r for r in rows if r[name] is not None]
        states[name] = CoTraining(known, [float(r[name] > 0) for r in known])
    del rows
    models = {name: s.model for name, s in states.items()}
    unlabelled = _prepared(docs).join(bounded(truth_of(labels).select("doc_id")), "doc_id", "left_anti")
    for _ in range(rounds if any(m["mix"] is not None for m in models.values()) else 0):
        moved = False
        for (name, view), (gradient, n) in pseudo_gradients(unlabelled, models).items():
            moved |= states[name].step(view, gradient, n)
        if not moved:
            break
        for s in states.values():
            if s.model["mix"] is not None:
                s.calibrate()
    return models


def score(docs: DataFrame, models: dict[str, dict]) -> DataFrame:
    """doc_id, p_quality, p_toxic and whether the document is kept: more likely good than not, and not toxic."""
    shared = docs.sparkSession.sparkContext.broadcast(models)

    def run(batches):
        import pyarrow as pa

        scorer = Scorer(shared.value)
        for batch in slices(batches):
            found = [scorer.score(r) for r in rows_of(batch)]
            good, toxic = [f["quality"] for f in found], [f["toxic"] for f in found]
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(good, pa.float64()), pa.array(toxic, pa.float64()), pa.array([_kept(g, t, shared.value) for g, t in zip(good, toxic, strict=True)], pa.bool_())], ["doc_id", "p_quality", "p_toxic", "keep"])

    return _prepared(docs).mapInArrow(run, SCORE_SCHEMA)


def _kept(good: float, toxic: float, models: dict[str, dict]) -> bool:
    """A question without a model rejects nothing."""
    return (good >= 0.5 or models["quality"]["mix"] is None) and (toxic < 0.5 or models["toxic"]["mix"] is None)


def keep_good(docs: DataFrame, labels: DataFrame, **options) -> DataFrame:
    """The kept rows of ``docs``, all columns."""
    shared, name = docs.sparkSession.sparkContext.broadcast(fit(docs, labels, **options)), uuid.uuid4().hex
    names = docs.columns
    text = lambda c: F.coalesce(F.col(c).cast("string"), F.lit("")) if c in names else F.lit("")
    length = F.expr("try_cast(n_chars as bigint)") if "n_chars" in names else F.lit(None).cast("long")

    @F.arrow_udf("boolean")
    def judge(texts, sources, langs, lengths):
        import pyarrow as pa

        found = map(held_scorer(name, shared.value).score, map(row_of, binaries(texts), sources.to_pylist(), langs.to_pylist(), lengths.to_pylist()))
        return pa.array([_kept(f["quality"], f["toxic"], shared.value) for f in found], pa.bool_())

    return docs.where(judge(text("text"), text("source"), text("lang"), length))


_HELD: dict[str, Scorer] = {}


def held_scorer(name: str, models: dict[str, dict]) -> Scorer:
    """The scorer of a fit, built once per worker; only the last one is kept."""
    if name not in _HELD:
        claim("scorer")
        _HELD.clear()
        _HELD[name] = Scorer(models)
    return _HELD[name]


CACHES["scorer"] = _HELD.clear
