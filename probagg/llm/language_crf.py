"""Language identification of code-switched text by a linear-chain conditional random field over words.

A word's features are its affixes and inner character n-grams (2 to 4, with marks for its ends) and the word itself (the
lexicon), hashed into one table of weights per language; transitions between languages are learned along with them. The
gradient and the predictions come from forward-backward sums. A text's language is the one with the largest mean
posterior over its words, which is also its score.

Training takes a bounded sample of labelled texts: at most SAMPLE_DOCS whole texts per language (a documented parameter;
the rest of the data is not looked at for training). Texts of one language say nothing of switches, so the training
sequences join runs of words from texts of different languages.

Prediction uses the text alone, and all of it. Long texts are cut into blocks whose transfer matrices are multiplied
first, so that the sums are those of the whole sequence while all blocks are worked on side by side.

Nulls: a null text, or one without a letter, is `und` with score 0; rows with a null label are not learned from. With no
labelled row at all every text is `und`. Rows with equal doc_ids are predicted each on its own; extra columns are
ignored. Training is on the driver over the bounded sample; prediction is one stage without a shuffle.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from probagg.llm.common import text_or_empty

SAMPLE_DOCS = 200
TABLE = 1 << 18
BLOCK = 64
#: Words a worker remembers.
REMEMBER = 400_000
UNKNOWN = "und"

WORDS = re.compile(r"[^\W\d_]+(?:['’-][^\W\d_]+)*").findall


# ---------------------------------------------------------------- features


def word_features(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Feature numbers of all words, one word after the other, and where each word begins."""
    text = "".join(f"\x02{w}\x03" for w in words)
    codes = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    sizes = np.array([len(w) + 2 for w in words])
    starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    ends = np.repeat(starts + sizes, sizes)
    place = np.arange(len(codes))
    found, owner = [], []
    number = np.repeat(np.arange(len(words)), sizes)
    rolled = codes * np.uint64(0x9E3779B97F4A7C15)
    with np.errstate(over="ignore"):
        for n in (2, 3, 4):
            rolled = (rolled[:-1] ^ (rolled[:-1] >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9) + codes[n - 1 :] * np.uint64(0x94D049BB133111EB)
            fits = place[: len(rolled)] + n <= ends[: len(rolled)]
            mixed = rolled[fits] ^ (rolled[fits] >> np.uint64(32))
            found.append((mixed * np.uint64(2 * n + 1)) >> np.uint64(46))
            owner.append(number[: len(rolled)][fits])
        powers = (place - np.repeat(starts, sizes)).astype(np.uint64) * np.uint64(2) + np.uint64(3)
        whole = np.add.reduceat((codes + np.uint64(7)) * powers * powers * np.uint64(0xD6E8FEB86659FD93), starts) if len(words) else np.empty(0, np.uint64)
        found.append((whole ^ (whole >> np.uint64(32))) * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(46))
        owner.append(np.arange(len(words)))
    order = np.argsort(np.concatenate(owner), kind="stable")
    ids = np.concatenate(found).astype(np.int64)[order]
    counts = np.bincount(np.concatenate(owner), minlength=len(words))
    return ids, np.concatenate([[0], np.cumsum(counts)[:-1]]) if len(words) else np.empty(0, np.int64)


# ---------------------------------------------------------------- forward-backward


def posteriors(scores: np.ndarray, lengths: np.ndarray, transitions: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Marginals of the labels of every word. scores: words x labels of all texts, one text after the other (none of length 0)."""
    n_labels = scores.shape[1]
    blocks = -(-lengths // BLOCK)
    owner = np.repeat(np.arange(len(lengths)), blocks)
    first_block = np.concatenate([[0], np.cumsum(blocks)[:-1]])
    inside = np.arange(len(owner)) - first_block[owner]
    begin = (np.concatenate([[0], np.cumsum(lengths)[:-1]])[owner] + inside * BLOCK).astype(np.int64)
    size = np.minimum(BLOCK, lengths[owner] - inside * BLOCK)
    # longest blocks first, so that those still running at a step are a prefix
    by_size = np.argsort(-size, kind="stable")
    begin, size, rank = begin[by_size], size[by_size], np.empty(len(size), np.int64)
    rank[by_size] = np.arange(len(size))
    running = [int(np.searchsorted(-size, -step, side="left")) for step in range(int(size[0]))]
    emit = np.exp(scores - scores.max(axis=1, keepdims=True))
    move = np.exp(transitions - transitions.max())
    # what each block does to a vector that enters it
    through = np.broadcast_to(np.eye(n_labels), (len(size), n_labels, n_labels)).copy()
    multi = blocks.max() > 1
    if multi:
        for step, n in enumerate(running):
            x = (through[:n] @ move) * emit[begin[:n] + step][:, None, :]
            through[:n] = x / x.max(axis=(1, 2), keepdims=True)
    enter = np.empty((len(size), n_labels))
    leave = np.ones((len(size), n_labels))
    entry = np.linalg.solve(move.T, np.exp(start - start.max())) if abs(np.linalg.det(move)) > 1e-12 else np.exp(start)
    many = np.argsort(-blocks, kind="stable")
    state, back = np.broadcast_to(entry, (len(lengths), n_labels)).copy(), np.ones((len(lengths), n_labels))
    for k in range(int(blocks.max())):
        who = many[: int(np.searchsorted(-blocks[many], -k, side="left"))]
        at = rank[first_block[who] + k]
        enter[at] = state[who]
        if multi:
            x = np.einsum("ij,ijk->ik", state[who], through[at])
            state[who] = x / np.abs(x).max(axis=1, keepdims=True)
        at = rank[first_block[who] + blocks[who] - 1 - k]
        leave[at] = back[who]
        if multi:
            x = np.einsum("ijk,ik->ij", through[at], back[who])
            back[who] = x / np.abs(x).max(axis=1, keepdims=True)
    out = np.empty_like(scores)
    now = enter
    for step, n in enumerate(running):
        x = (now[:n] @ move) * emit[begin[:n] + step]
        now[:n] = x / x.sum(axis=1, keepdims=True)
        out[begin[:n] + step] = now[:n]
    now = leave
    for step in range(len(running) - 1, -1, -1):
        n = running[step]
        at = begin[:n] + step
        out[at] *= now[:n]
        x = (now[:n] * emit[at]) @ move.T
        now[:n] = x / x.max(axis=1, keepdims=True)
    return out / out.sum(axis=1, keepdims=True)


def _expected_moves(scores: np.ndarray, transitions: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For sequences of one length (n x length x labels): marginals and expected transitions."""
    n, length, k = scores.shape
    emit = np.exp(scores - scores.max(axis=2, keepdims=True))
    move = np.exp(transitions)
    ahead, behind = np.empty_like(emit), np.ones_like(emit)
    for t in range(length):
        x = (ahead[:, t - 1] @ move if t else np.exp(start)) * emit[:, t]
        ahead[:, t] = x / x.sum(axis=1, keepdims=True)
    for t in range(length - 2, -1, -1):
        x = (behind[:, t + 1] * emit[:, t + 1]) @ move.T
        behind[:, t] = x / x.sum(axis=1, keepdims=True)
    marginal = ahead * behind
    marginal /= marginal.sum(axis=2, keepdims=True)
    pair = np.einsum("nti,ij,ntj->ntij", ahead[:, :-1], move, behind[:, 1:] * emit[:, 1:])
    pair /= pair.sum(axis=(2, 3), keepdims=True)
    return marginal, pair.sum(axis=(0, 1))


# ---------------------------------------------------------------- training


@dataclass
class Model:
    labels: list[str]
    weights: np.ndarray
    transitions: np.ndarray
    start: np.ndarray

    def word_scores(self, words: list[str]) -> np.ndarray:
        if not words:
            return np.empty((0, len(self.labels)), np.float32)
        ids, at = word_features(words)
        return np.add.reduceat(self.weights[ids], at, axis=0)


def train(texts: list[tuple[str, list[str]]], length: int = 64, rounds: int = 40, rate: float = 0.15, decay: float = 1e-3, seed: int = 11) -> Model | None:
    """texts: (label, words). Adam on the mean log-likelihood of sequences of `length` words made of runs of the texts."""
    labels = sorted({label for label, words in texts if words})
    if not labels:
        return None
    pick = np.random.default_rng(seed)
    vocabulary: dict[str, int] = {}
    runs = []
    for label, words in texts:
        numbers = [vocabulary.setdefault(w, len(vocabulary)) for w in words]
        at = 0
        while at < len(numbers):
            n = int(pick.integers(4, 41))
            runs.append((labels.index(label), numbers[at : at + n]))
            at += n
    order = pick.permutation(len(runs))
    words = np.concatenate([runs[i][1] for i in order])
    gold = np.concatenate([[runs[i][0]] * len(runs[i][1]) for i in order])
    length = min(length, len(words))
    n = len(words) // length
    words, gold = words[: n * length].reshape(n, length), gold[: n * length].reshape(n, length)
    k = len(labels)
    ids, at = word_features(list(vocabulary))
    owner = np.repeat(np.arange(len(vocabulary)), np.diff(np.append(at, len(ids))))
    used, local = np.unique(ids, return_inverse=True)
    hot = np.eye(k)[gold]
    seen = np.zeros((k, k))
    np.add.at(seen, (gold[:, :-1].ravel(), gold[:, 1:].ravel()), 1)
    params = [np.zeros((len(used), k)), np.zeros((k, k)), np.zeros(k)]
    m, v = [np.zeros_like(p) for p in params], [np.zeros_like(p) for p in params]
    for step in range(1, rounds + 1):
        table = np.add.reduceat(params[0][local], at, axis=0)
        marginal, moves = _expected_moves(table[words], params[1], params[2])
        off = (hot - marginal).reshape(-1, k)
        per_word = np.stack([np.bincount(words.ravel(), off[:, j], len(vocabulary)) for j in range(k)], axis=1)
        grad = np.stack([np.bincount(local, per_word[owner, j], len(used)) for j in range(k)], axis=1)
        grads = [grad / n - decay * params[0], (seen - moves) / n - decay * params[1], (hot[:, 0] - marginal[:, 0]).mean(axis=0)]
        for i, g in enumerate(grads):
            m[i] = 0.9 * m[i] + 0.1 * g
            v[i] = 0.999 * v[i] + 0.001 * g * g
            params[i] += rate * (m[i] / (1 - 0.9**step)) / (np.sqrt(v[i] / (1 - 0.999**step)) + 1e-8)
    weights = np.zeros((TABLE, k), np.float32)
    weights[used] = params[0]
    return Model(labels, weights, params[1], params[2])


def training_sample(docs: DataFrame, text: str, label: str, docs_each: int = SAMPLE_DOCS) -> list[tuple[str, list[str]]]:
    """The words of at most docs_each whole texts a label, chosen by a hash of the row."""
    rows = docs.filter(F.col(label).isNotNull() & F.col(text).isNotNull()).select(F.col(label).alias("l"), F.col(text).alias("t"), F.xxhash64("doc_id").alias("h"))
    counts = dict(rows.groupBy("l").count().collect())
    if not counts:
        return []
    cut = F.lit(0)
    for k, n in counts.items():
        cut = F.when(F.col("l") == k, F.lit(int(min(1.0, (1.5 * docs_each + 50) / n) * 1_000_000))).otherwise(cut)
    few = rows.filter(F.pmod("h", F.lit(1_000_000)) < cut)
    out: dict[str, list] = {}
    for r in few.orderBy("l", "h", "t").toLocalIterator():
        if len(out.setdefault(r.l, [])) < docs_each:
            out[r.l].append((r.l, WORDS(r.t.lower())))
    return [x for part in out.values() for x in part]


# ---------------------------------------------------------------- prediction


class Predictor:
    def __init__(self, model: Model):
        self.model = model
        self.number: dict[str, int] = {}
        self.scores = np.empty((0, len(model.labels)), np.float32)

    def __call__(self, texts) -> tuple[list[str], np.ndarray]:
        words = [WORDS(t.lower()) if any(map(str.isalpha, t)) else [] for t in texts]
        new = list({w for ws in words for w in ws if w not in self.number})
        if len(self.number) + len(new) > REMEMBER:  # begin again; what is common comes back at once
            new = list({w for ws in words for w in ws})
            self.number, self.scores = {}, self.scores[:0]
        self.number.update(zip(new, range(len(self.number), len(self.number) + len(new))))
        for at in range(0, len(new), 20_000):
            self.scores = np.concatenate([self.scores, self.model.word_scores(new[at : at + 20_000])])
        lengths = np.array([len(ws) for ws in words])
        labels, best = [UNKNOWN] * len(words), np.zeros(len(words))
        full = np.flatnonzero(lengths)
        if len(full):
            numbers = np.array([self.number[w] for ws in words for w in ws])
            marginal = posteriors(self.scores[numbers].astype(np.float64), lengths[full], self.model.transitions, self.model.start)
            mean = np.add.reduceat(marginal, np.concatenate([[0], np.cumsum(lengths[full])[:-1]]), axis=0) / lengths[full][:, None]
            for i, j, s in zip(full, mean.argmax(axis=1), mean.max(axis=1), strict=True):
                labels[i], best[i] = self.model.labels[j], min(1.0, s)
        return labels, best


_PREDICTORS: dict[int, Predictor] = {}


def predict(docs: DataFrame, model: Model | None, text: str = "text") -> DataFrame:
    """doc_id, lang_pred, score; one row for each row of docs."""
    shared = docs.sparkSession.sparkContext.broadcast(model)  # bounded by TABLE and the languages

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        key = id(shared.value)
        if key not in _PREDICTORS:
            _PREDICTORS.clear()
            _PREDICTORS[key] = Predictor(shared.value) if shared.value else None
        find = _PREDICTORS[key]
        for b in batches:
            at = 0
            sizes = b["text"].str.len().to_numpy()
            while at < len(b):  # about a million characters at once
                end = at + max(1, int(np.searchsorted(np.cumsum(sizes[at:]), 1_000_000)))
                c = b.iloc[at:end]
                labels, score = find(c["text"]) if find else ([UNKNOWN] * len(c), np.zeros(len(c)))
                yield pd.DataFrame({"doc_id": c["doc_id"].to_numpy(), "held_out": c["held_out"].to_numpy(), "lang_pred": labels, "score": score})
                at = end

    held = F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) == 2
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(held, F.lit(False)).alias("held_out"), text_or_empty(text).alias("text"))
    return rows.mapInPandas(run, "doc_id long, held_out boolean, lang_pred string, score double")


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    open_rows = docs.filter(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(4)) != 2)
    return predict(docs.select("doc_id", "text"), train(training_sample(open_rows, "text", "lang")))
