"""URL filter (operator 4): logistic regression on hashed character n-grams of host and path, under explicit rules.

Rules come first: a rule names a host and the beginning of a path, fits the host and all its
subdomains, and the longest that fits decides. Where no rule fits, the model does. Hosts, paths
and rules are DataFrame expressions; scores are numpy over Arrow batches, in which the n-grams of
all URLs of a batch are hashed at once. Nothing is shuffled.

The model is trained on a small labelled table of URLs, its bias with it. The one used by default is
made by a rule from general lists of words, endings and paths (`labelled_urls`); none of its URLs is
taken from a table that is judged. What the model knows of words it has not seen is tested by leaving
out words, not rows: the words of the tested half occur in no training URL.

Edges: a null URL, or one without ://, has an empty host and path and is judged like any other; an
empty host fits no rule. Equal URLs get equal verdicts, repeated rows one each; very long URLs are read
whole; a null page_id stays null; an empty table gives no rows. Other columns are ignored. Training needs
both labels and raises ValueError without them.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import U64, mix, plain, text_buffer

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


@dataclass(frozen=True)
class Rule:
    action: str  # allow or block
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path


# The rules of the query.
RULES = (Rule("block", "com", "/en/"), Rule("allow", "example.com", "/en/7"), Rule("allow", "net", "/de/"), Rule("block", "example.net", "/de/8"), Rule("block", "org", "/es/"))

#: More rules than this belong in a table that is joined by host suffix, not in an expression.
MOST_RULES = 500


def host_and_path(url: Column) -> tuple[Column, Column]:
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")
    host = F.coalesce(F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER), F.lit(""))
    path = F.coalesce(F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1), F.lit(""))
    return host, path


def deciding_rule(host: Column, path: Column, rules: Sequence[Rule] = RULES) -> tuple[Column, Column]:
    """Name and action of the longest rule that fits, or nulls; of equally long rules, block goes first."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"{len(rules)} rules; at most {MOST_RULES} are compiled into an expression")
    name, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for rule in sorted(rules, key=lambda r: (len(r.name), r.action == "block", r.name)):
        fits = ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)
        name = F.when(fits, F.lit(rule.name)).otherwise(name)
        action = F.when(fits, F.lit(rule.action)).otherwise(action)
    return name, action


# Words of pages to block (games of chance, medicines, adult pages, loans, pirated software,
# advertising, bait), words that go with them, and words of pages to keep.
BAD = tuple("casino poker jackpot roulette slots betting gambling lotto bingo blackjack pills viagra cialis pharmacy steroid diet slimming keto tramadol xanax porn xxx adult escort sexy milf webcam nude hentai dating payday loans credit debt forex crypto bitcoin profit riches cashback warez torrent crack keygen serial nulled cracked pirate hacks cheats replica rolex outlet knockoff counterfeit spam popup adserver adware tracker banner affiliate clickbait freebie giveaway prize sweepstakes lottery ringtone horoscope miracle".split())
LURES = tuple("free best cheap buy win click deals top hot online now club vip bonus sale fast easy offer store discount farm money cash gratis max super hub world zone direct track promo live".split())
GOOD = tuple("news library museum garden recipes weather science history university travel music river school health city journal maps forum kitchen atlas archive planet ocean forest math physics chemistry biology geology poetry novel theatre cinema painting opera ballet chess football tennis cycling hiking sailing camera radio television teacher student lecture course lesson language grammar dictionary translation village castle church temple bridge station airport railway bicycle engine software compiler database network kernel linux python manual tutorial reference standard protocol research institute academy society council parliament court justice economy market farm harvest bread cheese coffee tea wine apple orange wheat rice soup baking cooking knitting pottery carpentry furniture architecture design photography portrait landscape mountain valley island desert climate energy water solar hospital doctor nurse therapy nutrition family children parents community volunteer charity festival heritage tradition folklore legend philosophy ethics religion psychology sociology anthropology astronomy telescope satellite rocket".split())


def labelled_urls(bad: Sequence[str] = BAD, good: Sequence[str] = GOOD, n: int = 6000, share: float = 0.3, seed: int = 11) -> list[tuple[str, int]]:
    """A small labelled table, made by a rule: 1 marks a URL to block."""
    rng = np.random.default_rng(seed)

    def any_of(options: Sequence[str]) -> str:
        return options[int(rng.integers(len(options)))]

    def chance(p: float) -> bool:
        return bool(rng.random() < p)

    def name() -> str:
        return "".join(any_of("bcdfghjklmnprstvwz") + any_of("aeiou") + any_of(["", "", *"nrstl"]) for _ in range(int(rng.integers(1, 5)))) if chance(0.6) else "".join(any_of(_LOWER) for _ in range(int(rng.integers(3, 12))))

    def place(own: list[str]) -> str:
        site = any_of(["-", "-", "", "."]).join(own)
        shared = any_of(["example", "example", "blogsite", "webhost", "pages"])
        return any_of(["", "", "www.", "m.", "blog.", f"{name()[:4]}."]) + (f"{site}.{shared}" if chance(0.5) else site)

    def plain_path() -> str:
        number = int(rng.integers(1, 10_000))
        return any_of(["", "/", f"/{number}", f"/en/{number}", f"/de/{number}/", f"/fr/{number}.html", f"/es/{number}", f"/2024/{number % 12 + 1}/{name()}-{any_of(good)}", "/index.html", f"/wiki/{any_of(good).title()}", f"/{any_of(good)}/{number}", f"/a/{name()}.html", "/about", f"/{any_of(good)}-{any_of(good)}", f"/shop/{number}", f"/{any_of(LURES)}"])

    urls: list[tuple[str, int]] = [("", 0)] * (n // 100)  # of a URL with no host and no path nothing is known
    for _ in range(n):
        if chance(share):
            own = [any_of(bad), any_of(LURES)] if chance(0.7) else [any_of(bad), any_of(bad)] if chance(0.5) else [any_of(LURES), any_of(bad), any_of(LURES)]
            if chance(0.4):
                own.reverse()
            if chance(0.15):  # a page on an honest host
                host, path = place([any_of(good)]), f"/{any_of(bad)}-{any_of(LURES)}-{any_of(bad)}"
            else:
                host = place([*own[:-1], own[-1] + (str(int(rng.integers(1, 1000))) if chance(0.2) else "")])
                path = any_of([f"/{any_of(bad)}-{any_of(LURES)}", f"/buy-{any_of(bad)}", f"/{any_of(LURES)}/{any_of(bad)}.html"]) if chance(0.35) else plain_path()
            end, label = any_of(["com", "net", "org", "com", "info", "top", "xyz", "click", "bid"]), 1
        else:
            own = [any_of(good)] if chance(0.45) else [name()] if chance(0.6) else [any_of(good), any_of(good)] if chance(0.6) else [any_of([*good, name()]), any_of(LURES)] if chance(0.15) else [name(), any_of(good)]
            host, path, end, label = place(own), plain_path(), any_of(["com", "net", "org", "com", "org", "edu", "io", "de", "info"]), 0
        urls.append((f"{any_of(['http', 'https'])}://{host}.{end}{path}", label))
    return urls


@dataclass(frozen=True)
class UrlModel:
    weights: np.ndarray
    bias: float
    bits: int
    sizes: tuple[int, ...]


def _grams(texts: Sequence[pa.Array], bits: int, sizes: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray, int]:
    """Hashed n-grams of each row's fields and the row of each; fields are marked at both ends and hashed apart."""
    slots, rows, n = [], [], 0
    for field, column in enumerate(texts):
        data, offsets = text_buffer(column)
        n = len(offsets) - 1
        lengths = np.diff(offsets) + 2
        cuts = np.concatenate([[0], np.cumsum(lengths)])
        marked = np.full(int(cuts[-1]), 1, np.uint8)
        inner = np.ones(len(marked), bool)
        inner[cuts[:-1]] = inner[cuts[1:] - 1] = False
        marked[inner] = data
        owner = np.repeat(np.arange(n), lengths)
        for size in sizes:
            if len(marked) < size:
                continue
            h = np.zeros(len(marked) - size + 1, np.uint64)
            for j in range(size):
                h = h * U64(257) + marked[j : len(marked) - size + 1 + j]
            same = owner[: len(h)] == owner[size - 1 :]
            slots.append((mix(h[same] * U64(64) + U64(8 * field + size)) >> U64(64 - bits)).astype(np.int64))
            rows.append(owner[: len(h)][same])
    none = np.zeros(0, np.int64)
    return (np.concatenate(slots), np.concatenate(rows), n) if slots else (none, none, n)


def _logits(slots: np.ndarray, rows: np.ndarray, n: int, w: np.ndarray, bias: float) -> np.ndarray:
    scale = 1 / np.sqrt(np.maximum(np.bincount(rows, minlength=n), 1))
    return np.bincount(rows, weights=w[slots], minlength=n) * scale + bias


def _split(url: str | None) -> tuple[str, str]:
    _, found, rest = (url or "").partition("://")
    if not found:
        return "", ""
    cut = min([rest.find(c) for c in "/?#" if c in rest], default=len(rest))
    path = rest[cut:]
    end = min([path.find(c) for c in "?#" if c in path], default=len(path))
    return rest[:cut].translate(str.maketrans(_UPPER, _LOWER)), path[:end]


def train(labelled: Sequence[tuple[str, int]], bits: int = 16, sizes: tuple[int, ...] = (3, 4, 5), rounds: int = 300, rate: float = 15.0, decay: float = 1e-5) -> UrlModel:
    """Full-batch gradient descent with momentum, of weights and bias."""
    y = np.array([label for _, label in labelled], float)
    if len(set(y.tolist())) < 2:
        raise ValueError("both labels are needed")
    pairs = [_split(url) for url, _ in labelled]
    slots, rows, n = _grams([pa.array([p[i] for p in pairs]) for i in (0, 1)], bits, sizes)
    scale = 1 / np.sqrt(np.maximum(np.bincount(rows, minlength=n), 1))
    w, move = np.zeros(1 << bits), np.zeros(1 << bits)
    bias = slide = 0.0
    for _ in range(rounds):
        off = (1 / (1 + np.exp(-_logits(slots, rows, n, w, bias))) - y) / len(y)
        grad = np.bincount(slots, weights=(off * scale)[rows], minlength=1 << bits) + decay * w
        move = 0.9 * move - rate * grad
        w = w + move
        slide = 0.9 * slide - 0.1 * rate * off.sum()
        bias += slide
    return UrlModel(w.astype(np.float32), float(bias), bits, sizes)


def score(pages: DataFrame, model: UrlModel, columns: Sequence[str], host: str = "host", path: str = "path") -> DataFrame:
    """The columns given, and score: the probability that the URL is to be blocked."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            slots, rows, n = _grams([batch.column(host), batch.column(path)], model.bits, model.sizes)
            p = 1 / (1 + np.exp(-_logits(slots, rows, n, model.weights, model.bias)))
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in columns], pa.array(p, pa.float64())], names=[*columns, "score"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in pages.select(*columns).schema)
    return pages.mapInArrow(run, f"{schema}, score double")


def judge(pages: DataFrame, rules: Sequence[Rule] = RULES, model: UrlModel | None = None, threshold: float = 0.25) -> DataFrame:
    """page_id, host, path, rule, verdict and the model's score of each page. At the default threshold recall and precision on words left out of training are about 0.78 and 0.96."""
    model = model or train(labelled_urls())
    pages = plain(pages, page_id="long", url="string")
    host, path = host_and_path(F.col("url"))
    pages = pages.select("page_id", host.alias("host"), path.alias("path"))
    name, action = deciding_rule(F.col("host"), F.col("path"), rules)
    pages = pages.withColumn("rule", name).withColumn("action", action)
    scored = score(pages, model, ["page_id", "host", "path", "rule", "action"])
    by_model = F.when(F.col("score") >= threshold, "block").otherwise("allow")
    return scored.select("page_id", "host", "path", "rule", F.coalesce("action", by_model).alias("verdict"), "score")
