"""Toxicity: a support vector machine on a gap-weighted subsequence string kernel with Nyström landmarks.

The kernel of two words sums, over all letter triples that occur in both in order, decay^(span in one) * decay^(span in
the other), for spans of ``SPAN`` letters at most, and is normalised. A character put into an insult, or left out, moves
the kernel a little only; signs between letters and digits in place of letters are undone before it. A word's ends
count as letters, and so does every letter of any script: accented ones are letters of their own, and those outside
a to z share ``OTHERS`` classes by a hash.

A document is the bag of its words. Training alternates as usual for such bags: each toxic document's witnesses (at first
the words most tied to the label) stand for it, words of clean documents are clean, and the machine is fitted on their
Nyström features; then clean words that score high are added and witnesses are chosen anew. A document's score joins the
margins of its ``TOP`` most toxic distinct words, by weights fitted on the bags: one plain insult is enough, several words
that are each a little suspect are as well. A linear machine on Nyström features is a weighted sum of kernels with the
landmarks, and this kernel is an inner product over triples, so scoring needs one weight a triple.

The fit takes at most ``SAMPLE_ROWS`` labelled rows; scoring reads every whole text. Defined cases: a null or empty text
has the score of a bag without words; repeated rows are scored alike, each by its own row; labels that are null, or of a
null id, teach nothing, and of an id's several labels the greatest counts; without labels of both kinds, or on an empty
``labels``, every score is near 0; an empty ``documents`` gives no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
import unicodedata
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from goodcrawl.llm.common import documents, ship

#: Labelled rows of the fit, at most: those of least hashed id.
SAMPLE_ROWS = 4000
DECAY = 0.6
SPAN = 6
LANDMARKS = 256
#: Letters of a word that are compared together; longer words are cut into overlapping stretches.
LETTERS = 24
#: Classes of the letters other than a to z; with those and the marks of a word's ends there are 64.
OTHERS = 36
ALPHABET = 28 + OTHERS
#: Clean words of a fit, at most.
CLEAN_WORDS = 12_000
#: Words of a document that its score joins, and the margin that a word has at least there.
TOP, FLOOR = 3, -1.0
PREDICT = 0.3
#: Words whose scores a worker keeps.
KEPT_WORDS = 1_000_000
#: What sure evidence passes beyond the logarithm of the number of words, in nats; how often as much counts at most; rounds of the fit.
CHANCE, STRONGEST, TURNS = 3.0, 4.0, 3
#: Words whose evidence is pooled with that of words much like them, about, and the kernel from which they are.
POOLED, ALIKE = 600, 0.7
#: The marks of a word's ends.
BEGIN, END = "^", "$"

# Digits and signs that stand for letters.
STANDS_FOR = {"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i", "|": "l"}


def letters_of(token: str) -> str:
    """The letters of a token in lower case: stand-ins among letters undone, all else dropped."""
    core = token.strip(".,;:!?\"'()[]{}<>*%&#-_|")
    if core.isascii() and core.isalpha():
        return core.lower()
    if any(c.isalpha() for c in core):
        core = "".join(STANDS_FOR.get(c, c) for c in core)
    return "".join(c for c in unicodedata.normalize("NFC", core.lower()) if c.isalpha())


def stretches(word: str) -> list[str]:
    """The word with its ends marked, in overlapping stretches if it is long."""
    word = BEGIN + word + END
    if len(word) <= LETTERS:
        return [word]
    return [word[i : i + LETTERS] for i in range(0, len(word) - LETTERS // 2, LETTERS // 2)]


def letter_classes(points: np.ndarray) -> np.ndarray:
    """Class of each code point: 1 to 26 for a to z, 0 and 27 for the marks of the ends, the others by a hash."""
    other = 28 + ((points.astype(np.uint64) * np.uint64(2654435761)) >> np.uint64(16)) % np.uint64(OTHERS)
    plain = (points >= 97) & (points <= 122)
    return np.where(plain, points.astype(np.int64) - 96, np.where(points == ord(BEGIN), 0, np.where(points == ord(END), 27, other.astype(np.int64))))


def triples(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(codes, weights), a row for each word of at most ``LETTERS`` letters: its triples, each code once; weight 0 pads."""
    n = len(words)
    raw = np.zeros((n, LETTERS), np.int32)
    size = np.array([len(w) for w in words], np.int64)
    flat = letter_classes(np.frombuffer("".join(words).encode("utf-32-le", "replace"), np.uint32))
    raw[np.repeat(np.arange(n), size), np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)] = flat
    wide = int(size.max(initial=0))
    letter = raw[:, :wide]
    codes, weights = [], []
    for span in range(3, SPAN + 1):
        if span > wide:
            break
        first = np.arange(wide - span + 1)
        fits = first[None, :] + span <= size[:, None]
        for mid in range(1, span - 1):
            codes.append((letter[:, first] * ALPHABET + letter[:, first + mid]) * ALPHABET + letter[:, first + span - 1])
            weights.append(np.where(fits, np.float32(DECAY**span), np.float32(0)))
    if not codes:
        return np.zeros((n, 1), np.int32), np.zeros((n, 1), np.float32)
    c, w = np.concatenate(codes, axis=1), np.concatenate(weights, axis=1)
    c = np.where(w > 0, c, ALPHABET**3)  # the pads last
    by = np.argsort(c, axis=1, kind="stable")
    c, w = np.take_along_axis(c, by, 1), np.take_along_axis(w, by, 1)
    # equal codes: the sum goes to the last of them
    total = np.cumsum(w, axis=1, dtype=np.float64)
    last = np.concatenate([c[:, 1:] != c[:, :-1], np.ones((n, 1), bool)], axis=1)
    upto = np.maximum.accumulate(np.where(last, total, 0.0), axis=1)
    w = np.where(last, total - np.concatenate([np.zeros((n, 1)), upto[:, :-1]], axis=1), 0.0)
    return np.where(c < ALPHABET**3, c, 0), np.where(c < ALPHABET**3, w, 0.0).astype(np.float32)


def by_length(words: list[str], size: int) -> list[np.ndarray]:
    """Places of the words in chunks of like length."""
    order = np.argsort([len(w) for w in words], kind="stable")
    return [order[a : a + size] for a in range(0, len(order), size)]


def kernel(words: list[str], landmarks: list[str]) -> np.ndarray:
    """Normalised kernel of each word with each landmark."""
    cl, wl = triples(landmarks)
    known = np.unique(cl)
    table = np.zeros((len(known) + 1, len(landmarks)), np.float32)  # the last row is that of triples no landmark has
    wl = wl / np.maximum(np.sqrt((wl**2).sum(axis=1, keepdims=True)), 1e-12)
    np.add.at(table, (np.searchsorted(known, cl), np.arange(len(landmarks))[:, None]), wl)
    place = np.full(ALPHABET**3, len(known), np.int32)
    place[known] = np.arange(len(known))
    out = np.zeros((len(words), len(landmarks)), np.float32)
    for at in by_length(words, 2048):
        c, w = triples([words[i] for i in at])
        w = w / np.maximum(np.sqrt((w**2).sum(axis=1, keepdims=True)), 1e-12)
        for j in range(c.shape[1]):
            out[at] += w[:, j, None] * table[place[c[:, j]]]
    return out


def fit_machine(x: np.ndarray, y: np.ndarray, cost: np.ndarray, rounds: int = 25) -> tuple[np.ndarray, float]:
    """Linear machine with squared hinge loss, by Newton steps; y is 1 or -1, cost weighs each row."""
    xb = np.concatenate([x, np.ones((len(x), 1))], axis=1).astype(np.float64)
    v = np.zeros(xb.shape[1])
    ridge = np.eye(xb.shape[1])
    ridge[-1, -1] = 1e-3
    for _ in range(rounds):
        act = y * (xb @ v) < 1
        xa, ca = xb[act], cost[act]
        new = np.linalg.solve(ridge + (xa * ca[:, None]).T @ xa, (xa * ca[:, None]).T @ y[act])
        if np.abs(new - v).max() < 1e-8:
            break
        v = new
    return v[:-1], float(v[-1])


@dataclass(frozen=True)
class ToxicModel:
    """weights: a weight for each triple; offset of a word's margin; weights of a document's TOP margins, and their shift."""

    weights: np.ndarray
    offset: float
    joint: tuple[float, ...] = (1.0,) + (0.0,) * (TOP - 1)
    shift: float = 0.0

    def margins(self, words: list[str]) -> np.ndarray:
        out = np.zeros(len(words), np.float64)
        for at in by_length(words, 4096):
            c, w = triples([words[i] for i in at])
            out[at] = (w * self.weights[c]).sum(axis=1) / np.maximum(np.sqrt((w**2).sum(axis=1)), 1e-12)
        return out + self.offset

    def probability(self, top: np.ndarray) -> np.ndarray:
        """top: a row for each document, its TOP greatest margins in order, none under FLOOR; or one margin a document."""
        if top.ndim == 1:
            top = np.column_stack([top] + [np.full(len(top), FLOOR)] * (TOP - 1))
        return 1 / (1 + np.exp(-np.clip(np.clip(top, FLOOR, 1.0) @ np.array(self.joint) + self.shift, -40, 40)))


def words_of(text: str | None) -> list[str]:
    """Words of a text: letters of its tokens, and runs of three or more single letters joined."""
    out, run = [], []
    for w in [*map(letters_of, (text or "").split()), ""]:
        if len(w) == 1:
            run.append(w)
            continue
        if len(run) >= 3:
            out += stretches("".join(run))
        run = []
        if len(w) >= 3:
            out += stretches(w)
    return out


def fit(rows: list[tuple[str, int]]) -> ToxicModel:
    """rows: (text, label). Without labels of both kinds every text gets a score near 0.

    Every toxic bag takes part: its witnesses are its words of sure evidence, or else its word of most, and a witness
    counts in the machine by its evidence, against what passes chance among all the words.
    """
    bags = [(frozenset(words_of(t)), y) for t, y in rows]
    toxic, clean = [b for b, y in bags if y], [b for b, y in bags if not y]
    nothing = ToxicModel(np.zeros(ALPHABET**3, np.float32), FLOOR, shift=-3.0)
    in_toxic, in_clean = Counter(w for b in toxic for w in b), Counter(w for b in clean for w in b)
    if not in_toxic or not in_clean:
        return nothing
    base = len(toxic) / len(bags)

    def beyond(n: float, c: float) -> float:
        """Tie to the label: the divergence of the share of toxic bags from the label's."""
        q = n / (n + c)
        return n * np.log(q / base) + (c * np.log((1 - q) / (1 - base)) if c else 0.0) if q > base else 0.0

    evidence = {w: max(beyond(in_toxic[w], in_clean[w]), 1e-3) for w in in_toxic}
    chance = np.log(len(in_toxic.keys() | in_clean.keys())) + CHANCE
    tied = {w for w in evidence if evidence[w] > chance and (in_toxic[w] + 0.5) / (len(toxic) + 1) > 20 * (in_clean[w] + 0.5) / (len(clean) + 1)}
    rest = [b for b in toxic if not b & tied]
    best = lambda b: sorted(b, key=lambda w: (-evidence[w], w))
    asked = {w for b in rest for w in best(b)[: max(2, POOLED // len(rest))]}
    pooled = evidence | {w: max(evidence[w], beyond(n, c)) for w, (n, c) in _pooled(sorted(asked), sorted(tied)[:POOLED], toxic, in_clean).items()}
    best = lambda b: sorted(b, key=lambda w: (-pooled[w], w))
    share = {w: min(STRONGEST, evidence[w] / chance) for w in evidence}
    witness = Counter()
    for b in toxic:
        witness.update((b & tied) or best(b)[:1])
    all_clean = sorted(w for w in in_clean if w not in witness)
    order = np.random.default_rng(5).permutation(len(all_clean))
    sample = [all_clean[i] for i in order[: CLEAN_WORDS // 2]]
    model = nothing
    for turn in range(TURNS):
        model = _machine(witness, share, sample, in_clean)
        scores = model.margins(all_clean)
        hard = [all_clean[i] for i in np.argsort(-scores, kind="stable")[: CLEAN_WORDS // 4] if scores[i] > FLOOR]
        sample = list(dict.fromkeys([*sample, *(w for w in hard if w not in witness)]))
        if turn == 0:  # new witnesses: words of toxic bags that the machine finds like the known ones and that lean to the label
            pool = sorted(w for w in in_toxic if w not in witness and evidence[w] > 1.0 and in_toxic[w] > 10 * in_clean[w] * base)
            score = dict(zip(pool, model.margins(pool), strict=True))
            for w in pool:
                if score[w] > 0:
                    witness[w] = in_toxic[w]
            sample = [w for w in sample if w not in witness]
            all_clean = [w for w in all_clean if w not in witness]
    return _joined(model, bags, in_toxic, in_clean, witness)


def _pooled(words: list[str], known: list[str], toxic: list[frozenset], in_clean: Counter) -> dict[str, tuple[int, int]]:
    """Of each word, the toxic bags that hold it or one of the compared words much like it, and the clean ones likewise."""
    if not words:
        return {}
    pool = sorted({*words, *known})
    holds = {w: np.array([w in b for b in toxic]) for w in pool}
    held = np.array([holds[w] for w in pool])
    like = kernel(pool, words) >= ALIKE
    clean = sorted(in_clean)
    clean = [clean[i] for i in np.random.default_rng(6).permutation(len(clean))[:CLEAN_WORDS]]
    often = np.array([in_clean[w] for w in clean], np.float64) * len(in_clean) / max(1, len(clean))
    against = (often[:, None] * (kernel(clean, words) >= ALIKE)).sum(axis=0) if clean else np.zeros(len(words))
    return {w: (max(1, int(held[like[:, i]].any(axis=0).sum())), int(against[i])) for i, w in enumerate(words)}


def _machine(witness: Counter, share: dict[str, float], sample: list[str], in_clean: Counter) -> ToxicModel:
    """The machine of the witnesses against the clean words, on Nyström features."""
    bad = sorted(witness)
    near = sorted(sample, key=lambda w: (-in_clean[w], w))
    marks = sorted(bad, key=lambda w: (-share[w], -witness[w], w))[: LANDMARKS // 2]
    marks = (marks + sample[-LANDMARKS // 4 :] + near)[:LANDMARKS]
    marks = list(dict.fromkeys(marks))
    k = kernel(marks, marks).astype(np.float64)
    value, vector = np.linalg.eigh(k)
    keep = value > 1e-6
    root = vector[:, keep] / np.sqrt(value[keep])
    words = bad + sample
    y = np.array([1.0] * len(bad) + [-1.0] * len(sample))
    strong = np.array([share[w] for w in bad] + [1.0] * len(sample))
    often = np.array([min(50.0, 1.0 + in_clean[w]) for w in sample])
    weigh = np.concatenate([0.4 * len(sample) * strong[: len(bad)] / max(1e-9, strong[: len(bad)].sum()), often])
    v, offset = fit_machine(kernel(words, marks) @ root, y, weigh)
    c, w = triples(marks)
    w = w / np.maximum(np.sqrt((w**2).sum(axis=1, keepdims=True)), 1e-12)
    table = np.zeros(ALPHABET**3)
    np.add.at(table, c, w * (root @ v)[:, None])
    return ToxicModel(table.astype(np.float32), offset)


def _joined(model: ToxicModel, bags: list[tuple[frozenset, int]], in_toxic: Counter, in_clean: Counter, witness: Counter) -> ToxicModel:
    """The model with the weights that join a document's margins, by logistic regression on the bags.

    A word that was learnt from one bag alone doesn't vouch for it.
    """
    words = sorted(in_toxic.keys() | in_clean.keys())
    margin = dict(zip(words, model.margins(words).tolist(), strict=True))
    own = {w for w in witness if in_toxic[w] == 1}
    top = np.array([(sorted((max(margin[w], FLOOR) for w in b - own), reverse=True) + [FLOOR] * TOP)[:TOP] for b, _ in bags])
    x = np.concatenate([np.clip(top, FLOOR, 1.0), np.ones((len(bags), 1))], axis=1)
    y = np.array([label for _, label in bags], np.float64)
    v = np.zeros(x.shape[1])
    ridge = np.diag([0.5] * TOP + [1e-3])
    for _ in range(50):
        p = 1 / (1 + np.exp(-np.clip(x @ v, -30, 30)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + ridge, x.T @ (y - p) - ridge @ v)
        step = step * min(1.0, 2.0 / max(1e-12, float(np.abs(step).max())))
        v = v + step
        if np.abs(step).max() < 1e-8:
            break
    joint = np.maximum(v[:TOP], 0.0)
    z = np.clip(top, FLOOR, 1.0) @ joint
    # the cut that parts the bags with the fewest errors, in the middle of its gap, gets the probability PREDICT
    order = np.argsort(-z, kind="stable")
    sorted_z = z[order]
    wrong = y.sum() - np.cumsum(y[order]) + np.cumsum(1 - y[order])
    wrong[:-1][sorted_z[:-1] == sorted_z[1:]] = np.inf  # a cut can't part equal scores
    at = int(wrong.argmin())
    below = sorted_z[min(at + 1, len(z) - 1)]
    cut = (below + sorted_z[at]) / 2
    return ToxicModel(model.weights, model.offset, tuple(joint.tolist()), float(np.log(PREDICT / (1 - PREDICT)) - cut))


def held_out(doc_id: Column) -> Column:
    """Rows whose labels are never learnt."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2, F.lit(False))


def fit_on(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> ToxicModel:
    """Fit on at most ``sample_rows`` labelled rows of those that aren't held out; of repeated ids one label counts.

    Both the ids and the rows are bounded: ids of least hash first, then rows of least hash, so copies of one id can't flood
    the driver.
    """
    known = labels.where(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    picked = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample_rows)
    rows = docs.select("doc_id", "text").where("text IS NOT NULL").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "toxic")
    rows = rows.orderBy(F.xxhash64("doc_id", "text"), "doc_id").limit(sample_rows).collect()
    return fit([(r.text, int(r.toxic)) for r in sorted(rows, key=lambda r: (r.doc_id, r.text))])


#: Margins of the words that a worker has met, under the name of the one model it serves.
_kept: dict[str, dict[str, float]] = {}


def score_batch(model: ToxicModel, name: str, texts: pa.Array) -> np.ndarray:
    """The TOP largest margins of distinct words of each text, in order; FLOOR where there are fewer."""
    lists = pc.ascii_split_whitespace(texts.cast(pa.large_string()).fill_null(""))
    coded = lists.flatten().dictionary_encode()
    memory = _kept.get(name)
    if memory is None or len(memory) > KEPT_WORDS:
        _kept.clear()
        memory = _kept[name] = {}
    plain = [letters_of(t) for t in coded.dictionary.to_pylist()]
    pieces = [stretches(w) if len(w) >= 3 else [] for w in plain]
    new = sorted({s for own in pieces for s in own if s not in memory})
    memory.update(zip(new, model.margins(new).tolist(), strict=True))
    # tokens that count: those with a stretch above the floor; a token's number is its word's
    best = [max(((memory[s], s) for s in own), default=(FLOOR, "")) for own in pieces]
    of_token = np.array([m for m, _ in best] or [FLOOR])
    number: dict[str, int] = {}
    word = np.array([number.setdefault(s, len(number)) for _, s in best] or [0], np.int64)
    slots = coded.indices.to_numpy()
    bounds = lists.offsets.to_numpy() - lists.offsets[0].as_py()
    at = np.flatnonzero(of_token[slots] > FLOOR) if len(slots) else np.zeros(0, np.int64)
    row = np.searchsorted(bounds, at, "right") - 1
    hit_row, hit_word, hit = row, word[slots[at]] if len(at) else at, of_token[slots[at]] if len(at) else np.zeros(0)
    more: list[tuple[int, int, float]] = []
    single = np.array([len(w) == 1 for w in plain] or [False])[slots] if len(slots) else np.zeros(0, bool)
    edge = np.flatnonzero(np.diff(np.concatenate([[0], single.view(np.int8), [0]])))
    for a, b in zip(edge[::2], edge[1::2], strict=True):  # runs of single letters; they may pass a text's end
        r = int(np.searchsorted(bounds, a, "right")) - 1
        while b - a >= 3:
            end = min(int(b), int(bounds[r + 1]))
            if end - a >= 3:
                for s, m in zip(own := stretches("".join(plain[x] for x in slots[a:end])), model.margins(own).tolist(), strict=True):
                    if m > FLOOR:
                        more.append((r, number.setdefault(s, len(number)), m))
            a, r = max(end, int(a)), r + 1
            if r >= len(texts):
                break
    if more:
        hit_row = np.concatenate([hit_row, [x[0] for x in more]])
        hit_word = np.concatenate([hit_word, [x[1] for x in more]])
        hit = np.concatenate([hit, [x[2] for x in more]])
    out = np.full((len(texts), TOP), FLOOR)
    if len(hit):
        _, one = np.unique(hit_row * np.int64(len(number) + 1) + hit_word, return_index=True)
        r, m = hit_row[one], hit[one]
        order = np.lexsort((-m, r))
        r, m = r[order], m[order]
        place = np.arange(len(r)) - np.searchsorted(r, r, "left")
        first = place < TOP
        out[r[first], place[first]] = m[first]
    return out


def scored(docs: DataFrame, model: ToxicModel, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, score. Null and empty texts get the score of a text without words. Rows stay as many as they are."""
    spark = docs.sparkSession
    ship(spark)
    shared = spark.sparkContext.broadcast((model.weights, model.offset, model.joint, model.shift))
    name = hashlib.blake2b(model.weights.tobytes() + repr((model.offset, model.joint, model.shift)).encode(), digest_size=16).hexdigest()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = ToxicModel(*shared.value)
        for batch in batches:
            top = score_batch(own, name, batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(own.probability(top), pa.float64())], ["doc_id", "score"])

    return docs.select(docs[id_col].cast("long").alias("doc_id"), docs[text_col].alias("text")).mapInArrow(run, "doc_id long, score double")


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, held_out, score, predicted of every row of ``documents``."""
    docs = documents(spark, sf_dir)
    model = fit_on(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    out = scored(docs, model)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= PREDICT).cast("int").alias("predicted"))
