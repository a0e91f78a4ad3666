"""Quality rules as weak supervision.

Each rule votes good (+1) or bad (-1), or abstains (0), from statistics of the
whole text. Rows with the same votes share a pattern, and the counts of the
patterns, at most 3 to the number of rules, are all that expectation-maximisation
needs: it estimates each rule's accuracy in both classes without labels. A
document's verdict is the posterior probability that it is good.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import slices
from .common import text_of, written

WINDOW = 8
#: Frequent function words of English, German, French and Spanish.
STOP = frozenset(
    b"the of and to in is it that was for on are as with be by at this der die und in zu den das nicht von sie ist des sich mit dem "
    b"ein eine auf auch le la les de et des un une est que en du dans qui pour au par el los las y por con del se para".split()
)
_SYMBOLS = [bytes([c]) for c in b"#*$%&|<>"]
_PUNCT = np.zeros(256, bool)
_PUNCT[list(b".,;:?!")] = True
_SPACE = np.zeros(256, bool)
_SPACE[list(b" \t\n\x0b\x0c\r")] = True
_UPPER, _LETTER = np.zeros(256, bool), np.zeros(256, bool)
_UPPER[65:91] = True
_LETTER[65:91] = _LETTER[97:123] = True
COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def repeated(ids: np.ndarray, width: int = WINDOW) -> int:
    """Words that lie in a window of ``width`` words found twice or more."""
    n = len(ids) - width + 1
    if n < 2:
        return 0
    m = mixed(ids.astype(np.uint64) + np.uint64(0x9E3779B97F4A7C15))
    h = np.zeros(n, np.uint64)
    for k in range(width):
        h = mixed(h + m[k : k + n])
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    if not same.any():
        return 0
    twice = np.zeros(n, bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    edge = np.zeros(len(ids) + 1, np.int64)
    at = np.flatnonzero(twice)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + width, -1)
    return int((np.cumsum(edge[:-1]) > 0).sum())


def statistics(text: str | None) -> dict[str, float]:
    """Counts of the whole text and shares that rules use; a null text is an empty one."""
    raw = (text or "").encode()
    words = raw.split()
    n = len(words)
    seen: dict[bytes, int] = {}
    ids = np.fromiter((seen.setdefault(w, len(seen)) for w in words), np.int64, n)
    lines = [x for x in (text or "").split("\n") if x.strip(" \t\n\x0b\x0c\r")]
    chars = np.frombuffer(raw, np.uint8)
    space = _SPACE[chars]
    ends = np.append(space[1:], True) & ~space if len(chars) else space
    stop = np.fromiter((w.lower().rstrip(b".,;:?!") in STOP for w in seen), bool, len(seen))
    letters = int(_LETTER[chars].sum())
    some = max(n, 1)
    return {
        "n_words": n,
        "word_chars": len(text or "") - int(space.sum()),
        "n_symbols": sum(map(raw.count, _SYMBOLS)),
        "n_dup_lines": len(lines) - len(set(lines)),
        "n_repeat_words": repeated(ids),
        "upper": int(_UPPER[chars].sum()) / max(letters, 1),
        "echo": int((ids[1:] == ids[:-1]).sum()) / some,
        "punct": int((_PUNCT[chars] & ends).sum()) / some,
        "shout": raw.count(b"!!") / some,
        "stop": int(stop[ids].sum()) / some if n else 0.0,
        "lines": len(lines),
    }


def _bad_over(value: float, most: float) -> int:
    return -1 if value > most else 0


def _share(s: dict[str, float], name: str) -> float:
    return s[name] / max(s["n_words"], 1)


def _normal(value: float, low: float, high: float, bad: bool) -> int:
    return -1 if bad else 1 if low <= value <= high else 0


#: The rules: name and vote on the statistics. Most can only object, since the
#: lack of one fault says little; the last three can also speak for a text.
RULES: list[tuple[str, Callable[[dict[str, float]], int]]] = [
    ("symbols", lambda s: _bad_over(_share(s, "n_symbols"), 0.1)),
    ("upper", lambda s: _bad_over(s["upper"], 0.4)),
    ("repeats", lambda s: _bad_over(_share(s, "n_repeat_words"), 0.3)),
    ("echo", lambda s: _bad_over(s["echo"], 0.15)),
    ("shouts", lambda s: _bad_over(s["shout"], 0.1)),
    ("lines", lambda s: _bad_over(s["n_dup_lines"] / max(s["lines"], 1), 0.5)),
    ("word_length", lambda s: _normal(v := _share(s, "word_chars"), 3, 10, v < 2 or v > 15)),
    ("punctuation", lambda s: _normal(s["punct"], 0.02, 0.5, s["punct"] > 0.8)),
    ("function_words", lambda s: _normal(s["stop"], 0.05, 0.7, False)),
]


def votes(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, the five counts and ``pattern``: a letter for each rule, g, b or a dot."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in slices(whole, "text", 16_000_000):
                found = [statistics(t) for t in batch.column("text").to_pylist()]
                pattern = ["".join(".gb"[rule(s)] for _, rule in RULES) for s in found]
                counts = [pa.array([int(s[k]) for s in found], pa.int64()) for k in COUNTS]
                yield pa.RecordBatch.from_arrays([batch.column("doc_id"), *counts, pa.array(pattern, pa.string())], ["doc_id", *COUNTS, "pattern"])

    docs = text_of(docs, id_col, text_col)
    kinds = ", ".join(f"{k} long" for k in COUNTS)
    return docs.mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {kinds}, pattern string")


#: P(objects, abstains, speaks for it) before any data, for a bad and a good document, and the weight of
#: that in documents. It names the classes and keeps rules that never vote defined.
START = np.array([[0.3, 0.55, 0.15], [0.005, 0.5, 0.495]])
WEIGHT = 20.0


def _votes(patterns: list[str]) -> np.ndarray:
    """1 at (pattern, rule, kind of vote)."""
    return np.array([[[c == k for k in "b.g"] for c in p] for p in patterns], float).reshape(len(patterns), len(RULES), 3)


def _odds(cast: np.ndarray, share: float, p: np.ndarray) -> np.ndarray:
    """Posterior probability of good; p: (rule, class, kind of vote)."""
    logs = np.log(p[:, 1]) - np.log(p[:, 0])
    return 1 / (1 + np.exp(-np.clip(np.log(share / (1 - share)) + np.einsum("prk,rk->p", cast, logs), -50, 50)))


def fit_accuracies(counts: dict[str, int], rounds: int = 200, share: float = 0.85) -> tuple[float, np.ndarray]:
    """(share of good documents, P(vote | class) as (rule, class bad or good, kind)) by expectation-maximisation.

    counts: documents by pattern. Nothing to count gives the start values.
    """
    patterns = sorted(counts)
    n, cast = np.array([counts[x] for x in patterns], float), _votes(patterns)
    p = np.tile(START, (len(RULES), 1, 1))
    for _ in range(rounds if patterns else 0):
        good = _odds(cast, share, p)
        was, share = share, float(np.clip((n @ good + WEIGHT * share) / (n.sum() + WEIGHT), 0.01, 0.99))
        for c, weight in enumerate((n * (1 - good), n * good)):
            seen = np.einsum("p,prk->rk", weight, cast) + WEIGHT * START[c]
            p[:, c] = seen / seen.sum(1, keepdims=True)
        if abs(was - share) < 1e-9:
            break
    return share, p


def posterior(patterns: list[str], share: float, p: np.ndarray) -> list[float]:
    return _odds(_votes(patterns), share, p).tolist() if patterns else []


def judge_quality(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = 0.5) -> DataFrame:
    """doc_id, the five counts, base_failed, kept, quality for each row of docs.

    ``quality`` is the posterior probability; kept is quality of ``least`` or
    more, and false if base_failed (fewer than 20 words, or repeated windows
    hold over 30 % of them). A null text is an empty one. Rows are judged one by
    one, whatever their ids; an empty table gives an empty result.
    """
    found = written(votes(docs, id_col, text_col), "votes")
    counts = {r[0]: r[1] for r in found.groupBy("pattern").count().collect()}  # 3 ** len(RULES) rows at most
    share, p = fit_accuracies(counts)
    table = list(zip(counts, posterior(list(counts), share, p), strict=True))
    verdicts = docs.sparkSession.createDataFrame(table, "pattern string, quality double")
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return (
        found.join(F.broadcast(verdicts), "pattern")
        .withColumn("base_failed", failed)
        .withColumn("kept", ~failed & (F.col("quality") >= least))
        .select("doc_id", *COUNTS, "base_failed", "kept", "quality")
    )
