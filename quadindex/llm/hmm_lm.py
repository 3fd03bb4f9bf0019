"""Hidden Markov language model over words, trained by Baum-Welch, scored by the scaled forward recursion.

Tokens are ASCII-lower-cased words and one end per text. A state emits a word class, a class emits a word:
the ``OWN`` most frequent words (about) are classes of their own, other words share one of ``SHARED`` classes by a
checksum of their last characters, and the end is a class. P(word | class) comes from corpus counts smoothed by one half,
with one unseen word in every shared class, so the model is a proper distribution over texts. Parameters (start,
transitions, state-to-class emissions) have a fixed size, whatever the vocabulary.

Training: a few rounds on a small seed (``SEED_ROWS`` whole texts, chosen by a hash of their tokens, only the starting
point), then rounds over all training texts until the likelihood settles (``rounds`` at most): every task sums its expected
counts over the texts in its partition, a grouped sum adds the tasks up and the driver gets the fixed-size totals. Both
expectation and scoring are exact for texts of any length: a long one is worked on in segments, which are run from every
state at once; products of the segments' transfer matrices carry the forward and backward messages over the cuts.

Word counts grow with the corpus. A head of bounded size is broadcast; the other words of a text are joined to the table
of counts.

Defined cases: words of equal counts take their classes in the order of the words; a null or empty text is the end alone; null and repeated ids keep their rows; with no training rows every
count is zero and the model is the smoothed uniform one; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import math
import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from quadindex.llm.common import id_remainder, text_or_empty, written
from quadindex.llm.freq import frequencies, head, tails

OWN, SHARED, STATES = 2048, 1024, 8
END = OWN + SHARED
N_CLASSES = END + 1
SEGMENT, SEED_ROWS, BATCH_TOKENS = 2_048, 400, 400_000
#: Rounds end when the likelihood rises by less than this share.
SETTLED = 1e-3


def words(text: str) -> list[str]:
    return [w.decode("utf-8", "surrogatepass") for w in text.encode("utf-8", "surrogatepass").lower().split()]


def shared_class(word: str) -> int:
    return OWN + zlib.crc32(word[-3:].encode("utf-8", "surrogatepass")) % SHARED


class Params:
    """start: chances of the first state; moves: state to state; emits: class by state."""

    def __init__(self, start: np.ndarray, moves: np.ndarray, emits: np.ndarray):
        self.start, self.moves, self.emits = start, moves, emits

    @classmethod
    def first(cls, unigram: np.ndarray) -> Params:
        rng = np.random.default_rng(11)
        emits = unigram[:, None] * rng.uniform(0.5, 1.5, (N_CLASSES, STATES))
        moves = np.full((STATES, STATES), 0.1 / (STATES - 1))
        np.fill_diagonal(moves, 0.9)
        return cls(np.full(STATES, 1 / STATES), moves, emits / emits.sum(0))

    @classmethod
    def of_counts(cls, flat: np.ndarray, unigram: np.ndarray) -> Params:
        start, moves, emits = _parts(flat)
        start, moves, emits = start + 0.1, moves + 0.1, emits + 50 * unigram[:, None]
        return cls(start / start.sum(), moves / moves.sum(1, keepdims=True), emits / emits.sum(0))


def _parts(flat: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    a, b = STATES, STATES + STATES * STATES
    return flat[:a], flat[a:b].reshape(STATES, STATES), flat[b:N_COUNTS].reshape(N_CLASSES, STATES)


#: Counts of starts, moves and emissions; sums have the log-likelihood behind them.
N_COUNTS = STATES + STATES * STATES + N_CLASSES * STATES


class Sweep:
    """Sequences laid out by time: all first tokens, all second tokens, ...; the longest sequences come first."""

    def __init__(self, seqs: list[np.ndarray]):
        size = np.array([len(s) for s in seqs])
        self.order = np.argsort(-size, kind="stable")
        size = size[self.order]
        begin = np.cumsum(size) - size
        seq = np.repeat(np.arange(len(seqs)), size)
        when = np.arange(size.sum()) - np.repeat(begin, size)
        by_time = np.argsort(when, kind="stable")
        self.seen = np.concatenate([seqs[i] for i in self.order])[by_time]
        self.seq = seq[by_time]
        self.active = np.bincount(when)
        self.at = np.concatenate(([0], np.cumsum(self.active)))

    def forward(self, p: Params, begin: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Scaled forward values, scales, and each sequence's last values (in the given order of sequences)."""
        alpha, scale = p.emits[self.seen], np.empty(len(self.seen))
        now, ends = begin[self.order], np.empty((len(self.order), STATES))
        for t, n in enumerate(self.active):
            i, j = self.at[t], self.at[t + 1]
            cur = alpha[i:j]
            if t:
                if n < len(now):
                    ends[n : len(now)] = now[n:]
                cur *= now[:n] @ p.moves
            else:
                cur *= now
            s = cur.sum(1)
            scale[i:j] = s
            cur /= s[:, None]
            now = cur
        ends[: len(now)] = now
        back = np.empty_like(ends)
        back[self.order] = ends
        return alpha, scale, back

    def log_scales(self, scale: np.ndarray) -> np.ndarray:
        out = np.empty(len(self.order))
        out[self.order] = np.bincount(self.seq, weights=np.log(scale), minlength=len(self.order))
        return out


class Cuts:
    """Texts as segments, and the messages that cross the cuts between them."""

    def __init__(self, texts: list[np.ndarray], p: Params, segment: int):
        self.rows, owner = [], []
        for i, x in enumerate(texts):
            for k in range(0, len(x), segment):
                self.rows.append(x[k : k + segment])
                owner.append(i)
        self.owner = np.array(owner, dtype=np.int64)
        n = len(self.rows)
        #: A segment that doesn't begin its text; the states before it, and what follows its last state.
        self.later = np.concatenate(([False], self.owner[1:] == self.owner[:-1])) if n else np.zeros(0, bool)
        self.before, self.after = np.zeros((n, STATES)), np.ones((n, STATES))
        self.logs = np.zeros(len(texts))
        cut = self.later | np.concatenate((self.later[1:], [False])) if n else self.later
        self._messages(p, np.flatnonzero(cut).tolist())

    def _messages(self, p: Params, cut: list[int]) -> None:
        """Over the segments of texts that are cut: forward and backward, and the texts' log-likelihoods."""
        if not cut:
            return
        rows, begin = [], []
        for k in cut:
            for f in p.moves if self.later[k] else [p.start]:
                rows.append(self.rows[k])
                begin.append(f)
        sw = Sweep(rows)
        _, scale, last = sw.forward(p, np.array(begin))
        logs, at, transfer = sw.log_scales(scale), 0, {}
        for k in cut:
            m = STATES if self.later[k] else 1
            top = logs[at : at + m].max()
            transfer[k] = np.exp(logs[at : at + m] - top)[:, None] * last[at : at + m], top
            at += m
        for k in cut:
            matrix, top = transfer[k]
            v = self.before[k] @ matrix if self.later[k] else matrix[0]
            self.logs[self.owner[k]] += top + math.log(v.sum())
            if k + 1 < len(self.rows) and self.later[k + 1]:
                self.before[k + 1] = v / v.sum()
        for k in reversed(cut):
            if self.later[k]:
                v = transfer[k][0] @ self.after[k]
                self.after[k - 1] = v / v.max()


def expected_counts(texts: list[np.ndarray], p: Params, segment: int = SEGMENT) -> np.ndarray:
    """Sums of the Baum-Welch expectations over the texts, and the log-likelihood behind them."""
    cuts = Cuts(texts, p, segment)
    sw = Sweep(cuts.rows)
    later, before, after = cuts.later[sw.order], cuts.before[sw.order], cuts.after[sw.order]
    first = np.where(cuts.later[:, None], cuts.before @ p.moves, p.start)
    alpha, scale, _ = sw.forward(p, first)
    gamma = alpha.copy()
    moves = np.zeros((STATES, STATES))

    def ends(t: int, n: int) -> np.ndarray:
        """Backward values of the sequences that end at t: all but the first n."""
        own, a = after[n : sw.active[t]], alpha[sw.at[t] + n : sw.at[t + 1]]
        return own / (a * own).sum(1, keepdims=True)

    top = len(sw.active) - 1
    beta = ends(top, 0)
    gamma[sw.at[top] :] *= beta
    for t in range(top - 1, -1, -1):
        n, i, j, k = sw.active[t + 1], sw.at[t], sw.at[t + 1], sw.at[t + 2]
        ahead = p.emits[sw.seen[j:k]]
        ahead *= beta
        ahead /= scale[j:k, None]
        moves += alpha[i : i + n].T @ ahead
        beta = np.concatenate((ahead @ p.moves.T, ends(t, n)))
        gamma[i:j] *= beta
    ahead = p.emits[sw.seen[: sw.active[0]]] * beta / scale[: sw.active[0], None]
    moves += before[later].T @ ahead[later]
    moves *= p.moves
    start = gamma[: sw.active[0]][~later].sum(0)
    emits = np.stack([np.bincount(sw.seen, weights=gamma[:, s], minlength=N_CLASSES) for s in range(STATES)], axis=1)
    return np.concatenate((start, moves.ravel(), emits.ravel(), [np.log(scale).sum()]))


def log_likelihoods(texts: list[np.ndarray], p: Params, segment: int = 4096) -> np.ndarray:
    """Natural log of each text's probability under the class model; every text has a token at least."""
    out = np.zeros(len(texts))
    short = [i for i, x in enumerate(texts) if len(x) <= segment]
    if short:
        sw = Sweep([texts[i] for i in short])
        _, scale, _ = sw.forward(p, np.repeat(p.start[None], len(short), axis=0))
        out[short] = sw.log_scales(scale)
    long = [i for i, x in enumerate(texts) if len(x) > segment]
    if long:
        out[long] = Cuts([texts[i] for i in long], p, segment).logs
    return out


def _groups(it: Iterator[pa.RecordBatch], col: int) -> Iterator[tuple[pa.RecordBatch, list[np.ndarray]]]:
    """Slices of about BATCH_TOKENS tokens with their class sequences."""
    for b in it:
        seqs = [np.frombuffer(x.as_buffer(), dtype="<u2") for x in b.column(col)]
        begin, size = 0, 0
        for i, x in enumerate(seqs):
            size += len(x)
            if size >= BATCH_TOKENS or i + 1 == len(seqs):
                yield b.slice(begin, i + 1 - begin), seqs[begin : i + 1]
                begin, size = i + 1, 0


def train(classes: DataFrame, unigram: np.ndarray, rounds: int = 6, seed_rounds: int = 8) -> Params:
    """classes: (cls binary) of the training texts."""
    sc = classes.sparkSession.sparkContext
    p = Params.first(unigram)
    seed = written(classes.orderBy(F.xxhash64("cls"), "cls").limit(SEED_ROWS), "seed")
    for rows, n in ((seed, seed_rounds), (classes, rounds)):
        last = -math.inf
        for _ in range(n):
            params = sc.broadcast(p)

            def run(it: Iterator[pa.RecordBatch], params=params) -> Iterator[pa.RecordBatch]:
                total = np.zeros(N_COUNTS + 1)
                for _, seqs in _groups(it, 0):
                    total += expected_counts(seqs, params.value)
                i = np.flatnonzero(total)
                yield pa.RecordBatch.from_arrays([pa.array(i.astype(np.int32)), pa.array(total[i])], names=["i", "v"])

            sums = rows.select("cls").mapInArrow(run, "i int, v double").groupBy("i").agg(F.sum("v").alias("v")).toArrow()
            if not sums.num_rows:
                return p
            flat = np.zeros(N_COUNTS + 1)
            flat[sums.column(0).to_numpy()] = sums.column(1).to_numpy()
            p = Params.of_counts(flat, unigram)
            if flat[-1] - last < SETTLED * abs(flat[-1]):
                break
            last = flat[-1]
    return p


def score(docs: DataFrame, rounds: int = 6) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score); see the module's text."""
    spark = docs.sparkSession
    sc = spark.sparkContext
    rows = docs.select("doc_id", (id_remainder(docs["doc_id"], 5) == 1).alias("held_out"), text_or_empty(docs).alias("text"))
    vocab = written(frequencies(rows.where(~F.col("held_out")).select("text"), words), "vocabulary")
    n_train = rows.where(~F.col("held_out")).count()
    n_words, n_distinct = vocab.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count(F.lit(1))).first()
    total, distinct = n_words + n_train, n_distinct + (n_train > 0)
    log_base = math.log10(total + 0.5 * (distinct + 1))

    top = sorted(((r["s"], r["n"]) for r in head(vocab, bound=OWN).collect()), key=lambda r: (-r[1], r[0]))
    own = sc.broadcast({w: i for i, (w, _) in enumerate(top)})

    def classed(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in it:
            k = [own.value.get(w, -1) for w in b.column(0).to_pylist()]
            k = [shared_class(w) if c < 0 else c for c, w in zip(k, b.column(0).to_pylist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(k, pa.int32()), b.column(1)], names=["k", "n"])

    size, kinds = np.zeros(N_CLASSES), np.zeros(N_CLASSES)
    for k, n, m in vocab.mapInArrow(classed, "k int, n long").groupBy("k").agg(F.sum("n"), F.count(F.lit(1))).collect():
        size[k], kinds[k] = n, m
    size[END] = n_train
    unigram = (size + 0.5) / (size + 0.5).sum()
    log_class = np.log10(size + 0.5 * (kinds + 1))
    log_class[:OWN] = np.log10(size[:OWN] + 0.5)
    log_class[END] = math.log10(n_train + 0.5)

    known = head(vocab).toArrow()
    strings = known.column(0).to_pylist()
    index = sc.broadcast(({w: i for i, w in enumerate(strings)}, np.log10(known.column(1).to_numpy() + 0.5), np.array([own.value[w] if w in own.value else shared_class(w) for w in strings], dtype=np.int64), log_class))
    end_log = math.log10(n_train + 0.5)
    kind = rows.schema["doc_id"].dataType.simpleString()

    def encode(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, logs, classes, per_class = index.value
        get = at.get
        for b in it:
            out: list[list] = [[] for _ in range(6)]
            for x in b.column(3):
                ws = words(x.as_py())
                i = np.fromiter((get(w, -1) for w in ws), np.int64, len(ws))
                rare = np.flatnonzero(i < 0)
                k = classes[i] if len(classes) else np.zeros(len(ws), np.int64)
                tail = [ws[j] for j in rare.tolist()]
                if tail:
                    k[rare] = [shared_class(w) for w in tail]
                k = np.append(k, END)
                hit = i[i >= 0]
                for c, v in zip(out, (len(ws) + 1, len(hit) + (n_train > 0), float(logs[hit].sum()) + end_log, float(per_class[k].sum()), k.astype("<u2").tobytes(), Counter(tail)), strict=True):
                    c.append(v)
            types = (pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.binary())
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), b.column(2), *(pa.array(c, t) for c, t in zip(out, types, strict=False)), tails(out[5])], names=["rid", "doc_id", "held_out", "n_tokens", "known", "log_known", "log_class", "cls", "tail"])

    coded = rows.select(F.monotonically_increasing_id().alias("rid"), "doc_id", "held_out", "text")
    coded = written(coded.mapInArrow(encode, f"rid long, doc_id {kind}, held_out boolean, n_tokens long, known long, log_known double, log_class double, cls binary, tail array<struct<s: string, n: int>>"), "coded")
    params = sc.broadcast(train(coded.where(~F.col("held_out")).select("cls"), unigram, rounds))

    def forward(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b, seqs in _groups(it, 7):
            logs = log_likelihoods(seqs, params.value) / math.log(10)
            yield pa.RecordBatch.from_arrays([*b.columns[:7], pa.array(logs)], names=["rid", "doc_id", "held_out", "n_tokens", "known", "log_known", "log_class", "log_hmm"])

    scored = coded.drop("tail").mapInArrow(forward, f"rid long, doc_id {kind}, held_out boolean, n_tokens long, known long, log_known double, log_class double, log_hmm double")
    rare = coded.select("rid", F.explode("tail").alias("t")).select("rid", "t.s", F.col("t.n").alias("times"))
    rare = rare.join(vocab, "s", "left").groupBy("rid").agg(F.sum(F.col("times") * F.log10(F.coalesce("n", F.lit(0)) + 0.5)).alias("log_rare"), F.sum(F.when(F.col("n") > 0, F.col("times")).otherwise(0)).alias("rare"))
    logs = F.col("log_known") + F.coalesce("log_rare", F.lit(0.0))
    return scored.join(rare, "rid", "left").select(
        "doc_id",
        "held_out",
        "n_tokens",
        (F.col("known") + F.coalesce("rare", F.lit(0))).cast("long").alias("n_known"),
        F.lit(total).cast("long").alias("train_tokens"),
        (logs - F.col("n_tokens") * log_base).alias("base_score"),
        (logs - F.col("log_class") + F.col("log_hmm")).alias("score"),
    )
