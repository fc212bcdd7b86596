"""Toxicity by a weighted lexicon matched with an Aho-Corasick automaton.

Texts are folded before matching: compatibility forms (styled and full-width
letters), case, combining marks and invisible signs, Cyrillic and Greek
look-alikes, digit and sign substitutions inside words ('1d10t', '$tupid'), and
letters held down ('stuuupid').  The letters i, l, 1 and | fold to one sign, on
both sides, since writers exchange them.  A hit counts when it is a whole word
and no exception phrase covers it ('clown fish', with any blanks between its
words).  The score is the summed weight per 100 words.

The lexicon is a short built-in list plus words learned from labelled
documents, which is how other languages get theirs: a word enters with its
log-odds when it occurs in enough toxic documents and hardly in others.

Defined cases.  Null, empty and wordless texts score 0 with 0 hits.  Repeated
rows are scored each.  An empty table gives an empty result; without labels the
built-in list alone is used.  Only doc_id and text are read from the documents,
so other columns may have any names.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.llm.common import checkpointed, labelled_sample, large_text

BASE_WEIGHTS = {
    "idiot": 1.0, "idiots": 1.0, "moron": 1.0, "morons": 1.0, "stupid": 0.8, "scum": 1.2, "scumbag": 1.3, "loser": 0.8, "losers": 0.8, "pathetic": 0.8, "worthless": 0.9,
    "disgusting": 0.8, "trash": 0.6, "clown": 0.6, "imbecile": 1.0, "dumbass": 1.2, "jackass": 1.1, "bastard": 1.2, "bastards": 1.2, "bitch": 1.3, "asshole": 1.3, "assholes": 1.3, "retard": 1.3, "retarded": 1.2, "vermin": 1.0,
    "fuck": 1.2, "fucking": 1.1, "fucker": 1.3, "motherfucker": 1.5, "shithead": 1.3, "bullshit": 0.9, "cunt": 1.5, "whore": 1.4, "slut": 1.4, "dickhead": 1.3, "douchebag": 1.2, "wanker": 1.2, "subhuman": 1.4, "degenerate": 0.9, "cretin": 1.0, "halfwit": 0.9,
    "arschloch": 1.3, "wichser": 1.3, "schlampe": 1.3, "idioten": 1.0, "abschaum": 1.2, "connard": 1.3, "connasse": 1.3, "salope": 1.4, "encule": 1.4, "imbecil": 1.0, "idiota": 1.0, "estupido": 0.8, "gilipollas": 1.2, "cabron": 1.2, "pendejo": 1.2,
}
EXCEPTIONS = (
    "trash can", "trash cans", "trash bin", "trash talk", "clown fish", "class clown", "circus clown", "idiot proof", "idiot light", "stupid simple", "worthless stock", "loser tree", "sore loser", "pathetic fallacy", "degenerate matter", "degenerate case", "degenerate triangle",
)
THRESHOLD = 0.25
MAX_LABELLED = 20_000
MIN_TOXIC_DOCS = 3
MIN_LOG_ODDS = 3.0
MOST_CLEAN = 0.05

_LOOK = dict(zip("авсԁеһіјкӏмнорԛгѕтυνѡхуαβεικορτχ", "abcdehijklmhopqrstuvwxyabeikoptx"))
_FOLD = {ord(k): v for k, v in _LOOK.items()} | {ord(a): b for a, b in zip("013457", "oieast")} | {ord("l"): "i"}
_FOLD_ASCII = bytes(_FOLD.get(i, chr(i)).encode()[0] if i in _FOLD else i for i in range(256))
_SIGN = re.compile(r"(?<=\w)[!|](?=\w)|[$@](?=[^\W_])")
_SIGN_TO = {"!": "i", "|": "i", "$": "s", "@": "a"}
_HELD = re.compile(r"(\w)\1{2,}")
_WORD = re.compile(r"\w+")
_BLANKS = re.compile(r"\s+")
_WORD_BYTE = np.array([chr(i).isalnum() or i == 95 for i in range(128)] + [True] * 128)


class _Folding(dict):
    """Code point → folded one; marks and invisible signs go.  Filled as signs are met."""

    def __missing__(self, c: int):
        self[c] = out = None if unicodedata.category(chr(c)) in ("Mn", "Me", "Cf") else _FOLD.get(c, c)
        return out


_FOLDING = _Folding()


def _held(t: str) -> bool:
    """Some byte of a word stands three times in a row; a byte scan, since few texts have one."""
    raw = np.frombuffer(t.encode(), dtype=np.uint8)
    if len(raw) < 3:
        return False
    same = raw[1:] == raw[:-1]
    return bool((same[1:] & same[:-1] & _WORD_BYTE[raw[2:]]).any())


def fold(text: str) -> str:
    """Folding of texts and lexicon alike; ASCII texts take a byte-table path."""
    t = text.lower() if text.isascii() else _unmarked(unicodedata.normalize("NFKD", unicodedata.normalize("NFKC", text).casefold()))
    if "$" in t or "@" in t or "!" in t or "|" in t:
        t = _SIGN.sub(lambda m: _SIGN_TO[m[0]], t)
    if t.isascii():
        t = t.encode().translate(_FOLD_ASCII).decode()
        return _HELD.sub(r"\1", t) if _held(t) else t
    return _HELD.sub(r"\1", t.translate(_FOLDING))


def _unmarked(t: str) -> str:
    """Without the usual combining marks; what is left of Latin scripts is mostly ASCII, for which the byte table serves."""
    c = np.frombuffer(t.encode("utf-32-le", "surrogatepass"), dtype="<u4")
    return c[(c < 0x300) | (c > 0x36F)].tobytes().decode("utf-32-le", "surrogatepass")


def build_automaton(weights: dict[str, float], exceptions: tuple[str, ...] = EXCEPTIONS):
    """Automaton whose values are (length, weight); exception phrases have weight None.  None for an empty lexicon."""
    import ahocorasick

    a = ahocorasick.Automaton()
    for w, x in weights.items():
        if f := fold(w):
            a.add_word(f, (len(f), max(x, a.get(f)[1] if f in a else x)))
    for e in exceptions:
        if f := fold(e):
            a.add_word(f, (len(f), None))
    if not len(a):
        return None
    a.make_automaton()
    return a


def hits(automaton, folded: str) -> tuple[int, float]:
    """(number, summed weight) of whole-word matches outside exception phrases."""
    if automaton is None or not folded:
        return 0, 0.0
    found, covered = _matches(automaton, folded)
    if found:
        tight = _BLANKS.sub(" ", folded)  # phrases have one blank between words; only texts with a hit pay for it
        if tight != folded:
            found, covered = _matches(automaton, tight)
    if covered:
        found = [f for f in found if not any(a <= f[0] and f[1] <= b for a, b, _ in covered)]
    return len(found), sum(f[2] for f in found)


def _matches(automaton, folded: str) -> tuple[list, list]:
    found, covered, n = [], [], len(folded)
    for end, (length, weight) in automaton.iter(folded):
        start = end - length + 1
        if (start and folded[start - 1].isalnum()) or (end + 1 < n and folded[end + 1].isalnum()):
            continue
        (covered if weight is None else found).append((start, end, weight))
    return found, covered


def learn_lexicon(docs: DataFrame, labels: DataFrame, bound: int = MAX_LABELLED) -> dict[str, float]:
    """Weights learned from at most ``bound`` labelled documents: log-odds of a folded word, scaled so that the built-in words stay comparable."""

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count: Counter = Counter()
        for b in batches:
            for text, y in zip(b.column("text").to_pylist(), b.column("__label").to_pylist()):
                for w in set(_WORD.findall(fold(text or ""))):
                    count[w, y] += 1
                count["", y] += 1
        yield pa.RecordBatch.from_pydict({"w": pa.array([k[0] for k in count], pa.string()), "y": pa.array([k[1] for k in count], pa.int32()), "n": pa.array(list(count.values()), pa.int64())})

    counted = checkpointed(labelled_sample(docs, labels, "toxic", bound, ["text"]).mapInArrow(words, "w string, y int, n long").groupBy("w").agg(F.sum(F.when(F.col("y") == 1, F.col("n")).otherwise(0)).alias("t"), F.sum(F.when(F.col("y") == 0, F.col("n")).otherwise(0)).alias("c")).where(f"w = '' OR (t >= {MIN_TOXIC_DOCS} AND length(w) > 3 AND c <= {MOST_CLEAN} * t)"))
    total = counted.where("w = ''").first()
    if total is None or not total["t"] or not total["c"]:
        return dict(BASE_WEIGHTS)
    odds = F.log(((F.col("t") + 0.5) / (total["t"] + 1.0)) / ((F.col("c") + 0.5) / (total["c"] + 1.0)))
    return BASE_WEIGHTS | {r["w"]: round(min(1.5, r["odds"] / 5.0), 4) for r in counted.where("w <> ''").select("w", odds.alias("odds")).where(f"odds >= {MIN_LOG_ODDS}").collect()}


def score(docs: DataFrame, weights: dict[str, float] | None = None, exceptions: tuple[str, ...] = EXCEPTIONS, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, n_words, n_hits, toxicity (weight per 100 words), toxic; one map over the whole texts, no shuffle."""
    weights = BASE_WEIGHTS if weights is None else weights

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        automaton = build_automaton(weights, exceptions)
        for batch in batches:
            texts = large_text(batch.column("text"))
            number, total = [], []
            for t in texts:
                n, w = hits(automaton, fold(t.as_py()))
                number.append(n)
                total.append(w)
            words = pc.list_value_length(pc.utf8_split_whitespace(pc.utf8_trim_whitespace(texts))).cast(pa.int64())
            blank = pc.equal(pc.binary_length(pc.utf8_trim_whitespace(texts)), 0)
            words = pc.if_else(blank, 0, words)
            s = pc.round(pc.divide(pc.multiply(pa.array(total, pa.float64()), 100.0), pc.max_element_wise(words, 1).cast(pa.float64())), 6)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), words, pa.array(number, pa.int64()), s, pc.greater_equal(s, threshold)], names=["doc_id", "n_words", "n_hits", "toxicity", "toxic"])

    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_words long, n_hits long, toxicity double, toxic boolean")
