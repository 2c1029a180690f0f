"""Language identification by a string kernel.

The kernel is the blended spectrum of presence: two texts are compared by the character
n-grams (n = 1 to 4, as 64-bit hashes) that both contain, normalised by the geometric mean of
their numbers.  Nystroem landmarks (texts of each language) give explicit features;
one-versus-rest ridge regression is solved in them.  As the kernel is linear in the presence
vector, the landmarks' coefficients fold into one weight row for each n-gram of a landmark, and
a batch of whole texts is scored by the product of its sparse presence matrix with those rows.

Fitting uses every labelled text: executors add up the normal equations of their texts' kernel
features, and the driver gets sums of the size landmarks x landmarks.  Only the landmarks' n-grams
reach the driver; a landmark is drawn by hash among the labelled texts of its language, those over
``long`` characters last.  More than ``most_labels`` labels raise ValueError.

Every text is scored, whole.  A null text, or one without a letter, is ``und`` with score 0; as
a labelled row it is left out.  Ties go to the first language in order.  With no labelled row every
text is ``und``.  Equal rows get equal results; an empty table gives an empty result.  Columns of
the input stay, whatever their names; an input column named as an output column is replaced.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, lean, pieces

UNKNOWN = "und"
LENGTHS = (1, 2, 3, 4)
#: Model: languages, the landmarks' n-grams in order, and a weight row for each.
Model = tuple[list[str], np.ndarray, np.ndarray]


def grams(text: str) -> np.ndarray:
    """Distinct hashed n-grams of a text, in order; letters in lower case, all else one blank."""
    points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4")
    if not len(points):
        return np.zeros(0, np.uint64)
    plain = np.where((points < 128) & ~(((points >= 97) & (points <= 122))), 32, points)
    keep = np.ones(len(plain), bool)
    keep[1:] = (plain[1:] != 32) | (plain[:-1] != 32)
    x = np.concatenate([[32], plain[keep], [32]]).astype(np.uint64)
    out, h = [], np.zeros(len(x), np.uint64)
    for n in range(1, max(LENGTHS) + 1):
        h = (h[: len(x) - n + 1] * np.uint64(0x9E3779B97F4A7C15) + x[n - 1 :] + np.uint64(n)) * np.uint64(0xD6E8FEB86659FD93)
        h = h ^ (h >> np.uint64(32))
        if n in LENGTHS:
            out.append(h)
    h = np.sort(np.concatenate(out))
    return h[np.concatenate([[True], h[1:] != h[:-1]])]


def lettered(text: str | None) -> bool:
    return bool(text) and any(map(str.isalpha, text))


def project(texts: list[str], vocab: np.ndarray, rows: np.ndarray) -> np.ndarray:
    """The texts' presence vectors (of unit length) times rows, which stand for the n-grams of vocab."""
    out = np.zeros((len(texts), rows.shape[1]))
    for i, t in enumerate(texts):
        g = grams(t)
        at = np.searchsorted(vocab, g)
        at[at == len(vocab)] = 0
        out[i] = rows[at[vocab[at] == g]].sum(0) / np.sqrt(max(len(g), 1))
    return out


def marks_of(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """All n-grams of the landmarks in order, and the landmarks' presence vectors (n-grams x landmarks)."""
    vocab = np.unique(np.concatenate(sets))
    marks = np.zeros((len(vocab), len(sets)), np.float32)
    for j, s in enumerate(sets):
        marks[np.searchsorted(vocab, s), j] = 1 / np.sqrt(len(s))
    return vocab, marks


def solve(gram: np.ndarray, kk: np.ndarray, ky: np.ndarray, n: float, ridge: float) -> np.ndarray:
    """Landmark coefficients of ridge regression in the Nystroem features, from the kernel sums K'K and K'Y."""
    value, vector = np.linalg.eigh(gram)
    good = value > 1e-8 * value.max()
    root = vector[:, good] / np.sqrt(value[good])  # features are the kernel with the landmarks times this
    return root @ np.linalg.solve(root.T @ kk @ root + ridge * n * np.eye(root.shape[1]), root.T @ ky)


def train(df: DataFrame, text: str = "text", label: str = "lang", row_id: str = "doc_id", landmarks: int = 64, ridge: float = 1e-3, most_labels: int = 256, long: int = 100_000) -> Model:
    """A model of all rows that have a label and a text with a letter."""
    none: Model = ([], np.zeros(1, np.uint64), np.zeros((1, 0), np.float32))
    spark = df.sparkSession
    known = df.filter(F.col(label).isNotNull() & F.col(text).rlike(r"\p{L}")).select(F.col(label).cast("string").alias("label"), F.col(text).alias("text"), F.col(row_id).cast("string").alias("id"))
    names = sorted(r[0] for r in known.select("label").distinct().limit(most_labels + 1).collect())
    if len(names) > most_labels:
        raise ValueError(f"over {most_labels} labels")
    if not names:
        return none
    place = [(F.length("text") > long).cast("int"), F.xxhash64("id", "text"), F.col("id")]
    first = F.row_number().over(Window.partitionBy("label").orderBy(*place))
    drawn = known.select("label", "text", "id", first.alias("n")).filter(F.col("n") <= max(1, landmarks // len(names)))

    def sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array([grams(t).tobytes() for t in b.column(2).to_pylist()], pa.binary())], ["label", "n", "grams"])

    taken = sorted(drawn.select("label", "n", "text").mapInArrow(lean(sets), "label string, n int, grams binary").collect())
    vocab, marks = marks_of([np.frombuffer(r.grams, np.uint64) for r in taken])
    shared = spark.sparkContext.broadcast((names, vocab, marks))  # the landmarks' n-grams
    size, kinds = len(taken), len(names)

    def sums(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, vocab, marks = shared.value
        place, total = {n: i for i, n in enumerate(names)}, np.zeros((size, size + kinds + 1))
        for b in batches:
            for s in pieces(b.column(0)):
                texts, y = b.column(0)[s].to_pylist(), [place[v] for v in b.column(1)[s].to_pylist()]
                k = project(texts, vocab, marks)
                total[:, :size] += k.T @ k
                total[:, size:-1] += k.T @ np.eye(kinds)[y]
                total[0, -1] += len(texts)
        yield pa.RecordBatch.from_arrays([pa.array([total.tobytes()], pa.binary())], ["raw"])

    def add(table: pa.Table) -> pa.Table:
        total = np.sum([np.frombuffer(x.as_py()) for x in table.column("raw")], axis=0)
        return pa.table({"salt": table.column("salt")[:1], "raw": pa.array([total.tobytes()], pa.binary())})

    parts = known.select("text", "label").mapInArrow(lean(sums), "raw binary").withColumn("salt", F.pmod(F.xxhash64("raw"), F.lit(64)).cast("int"))
    rows = parts.select("salt", "raw").groupBy("salt").applyInArrow(add, "salt int, raw binary").collect()  # 64 sums at most
    total = np.sum([np.frombuffer(r.raw) for r in sorted(rows)], axis=0).reshape(size, size + kinds + 1)
    coefficients = solve((marks.T @ marks).astype(np.float64), total[:, :size], total[:, size:-1], total[0, -1], ridge)
    return names, vocab, (marks @ coefficients).astype(np.float32)


def predict(df: DataFrame, model: Model, text: str = "text", language: str = "lang_pred", score: str = "score") -> DataFrame:
    """df with the predicted language and its score (0 to 1)."""
    shared = df.sparkSession.sparkContext.broadcast(model)  # the landmarks' n-grams by the number of languages
    plain = [F.col(f"`{c}`") for c in df.columns if c not in (language, score)]
    schema = df.select(*plain).schema.add(language, "string").add(score, "double")
    (own,) = fresh(df.columns, "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, vocab, weights = shared.value
        for b in batches:
            for s in pieces(b.column(b.num_columns - 1)):
                cut = b.slice(s.start, s.stop - s.start)
                texts = cut.column(b.num_columns - 1).to_pylist()
                said, value = [UNKNOWN] * len(texts), np.zeros(len(texts))
                has = [i for i, t in enumerate(texts) if lettered(t)] if names else []
                if has:
                    scores = project([texts[i] for i in has], vocab, weights)
                    value[has] = np.clip(scores.max(axis=1), 0, 1)
                    for i, c in zip(has, scores.argmax(axis=1)):
                        said[i] = names[c]
                yield pa.RecordBatch.from_arrays([*cut.columns[:-1], pa.array(said, pa.string()), pa.array(value)], names=[f.name for f in schema])

    return df.select(*plain, F.col(text).alias(own)).mapInArrow(lean(run), schema)
