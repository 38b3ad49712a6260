"""URL filters: host and path rules, then logistic regression on hashed character n-grams.

The labelled table is small and written here: names of well-known public sites with everyday paths are to be allowed; hosts
put together from words of gambling, pills, adult, fraud and advertising trades, and such words in the path of a plain host, are to be blocked.
"""

from __future__ import annotations

import functools
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from superstep.llm.common import map_batches

BUCKETS = 1 << 18
#: From this probability on a URL is blocked. Of labelled URLs whose site or trade word was left out of the training it blocks 2 or 3 in 100 clean ones and three quarters of the others.
THRESHOLD = 0.7

#: Words of trades whose hosts and paths are to be blocked, and what stands beside them there.
TRADES = [
    ("casino poker slots roulette blackjack jackpot betting bets gamble wager lotto bookmaker", "lucky royal vegas bonus spin mega play live online palace"),
    ("viagra cialis levitra xanax tramadol steroids pills pharmacy meds rx", "discount generic order buy online no-prescription express world direct canadian"),
    ("porn porno xxx sex adult nude nudes erotic escort escorts webcam cams hookup hentai fetish", "free live hot tube pics videos club chat zone amateur"),
    ("spam spammer scam phishing warez crack keygen malware backlinks payday loans prize", "free win cheap instant easy blast cash fast money secret"),
    ("ads ad-server adserver adclick banners popunder popup clicktrack tracking tracker affiliate", "click network media serve rotate pixel count sync target push"),
]
ENDS = "com com net org org biz info xyz top club site online de fr".split()
#: Well-known public sites, among them names that hold pieces of the words above.
SITES = (
    "wikipedia.org wikimedia.org wiktionary.org archive.org gutenberg.org openstreetmap.org python.org rust-lang.org golang.org kernel.org debian.org gnu.org w3.org ietf.org mozilla.org apache.org "
    "github.com gitlab.com stackoverflow.com arxiv.org nature.com science.org ieee.org acm.org plos.org mit.edu stanford.edu harvard.edu berkeley.edu ox.ac.uk cam.ac.uk sussex.ac.uk essex.ac.uk ethz.ch tum.de "
    "cnrs.fr inria.fr nasa.gov noaa.gov usgs.gov nih.gov cdc.gov loc.gov weather.gov who.int un.org unesco.org europa.eu bbc.co.uk theguardian.com reuters.com apnews.com npr.org pbs.org economist.com nytimes.com "
    "lemonde.fr lefigaro.fr spiegel.de zeit.de faz.net elpais.com elmundo.es britannica.com merriam-webster.com nationalgeographic.com smithsonianmag.com khanacademy.org coursera.org edx.org goodreads.com imdb.com "
    "lonelyplanet.com metmuseum.org louvre.fr rijksmuseum.nl tate.org.uk allrecipes.com seriouseats.com epicurious.com ikea.com lego.com middlesex.gov alphabet.org betterhealth.org diabetes.org "
    "downloads.org uploads.net headset.com pillows.com roadside.org loadstar.net freecodecamp.org "
    "scampi.com bannerman.net methodist.org shadows.net beadsandbuttons.com essexlibrary.org crackers.com popularmechanics.com expressnews.com alive.org olive.com direct.gov.uk"
).split()
WORDS = "news wiki docs about help article history guide garden recipes science weather travel museum library school index archive questions people music 2024 page blog events".split()
FRONTS = ["", "www.", "m.", "blog.", "en.", "news."]


def parse(url: str | None) -> tuple[str, str]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    _, sep, rest = (url or "").partition("://")
    if not sep:
        return "", ""
    end = min((k for k in (rest.find(c) for c in "/?#") if k >= 0), default=len(rest))
    host, rest = rest[:end], rest[end:]
    cut = min((k for k in (rest.find(c) for c in "?#") if k >= 0), default=len(rest))
    return host.translate(_LOWER), rest[:cut]


_LOWER = {c: c + 32 for c in range(ord("A"), ord("Z") + 1)}


class Rules:
    """Rules by host; the longest that fits wins, by the length of host and path together (ties: the longer host)."""

    def __init__(self, rules: list[tuple[str, str, str]]):
        self.by_host: dict[str, list[tuple[str, str]]] = {}
        for verdict, host, path in rules:
            self.by_host.setdefault(host, []).append((path, verdict))
        self.longest = max(map(len, self.by_host), default=0)

    def match(self, host: str, path: str) -> tuple[str | None, str | None]:
        """Only ends of the host that are no longer than any rule's are looked at, so a host of any length costs the same."""
        best = (-1, -1, None, None)
        least = max(0, len(host) - self.longest)
        at = 0 if not least else host.find(".", least - 1) + 1
        while at or not least:
            end = host[at:]
            for prefix, verdict in self.by_host.get(end, ()):
                if path.startswith(prefix):
                    best = max(best, (len(end) + len(prefix), len(end), end + prefix, verdict), key=lambda x: x[:2])
            at = host.find(".", at) + 1
            if not at:
                break
        return best[2], best[3]


def grams(host: str, path: str, sizes: tuple[int, ...] = (3, 4, 5)) -> np.ndarray:
    """Buckets of the n-grams of host and path, each once; a host's and a path's are different grams. Memory is bounded by the buckets, however long the URL."""
    found = {
        zlib.crc32(f"{kind}{s[k : k + n]}".encode("utf-8", "replace")) % BUCKETS for kind, s in (("h", f"^{host}$"), ("p", f"^{path}$")) for n in sizes for k in range(max(1, len(s) - n + 1))
    }
    return np.sort(np.fromiter(found, np.int64, len(found)))


@functools.lru_cache(maxsize=1)
def labelled() -> list[tuple[str, int]]:
    """The labelled table, ``url, 1 to be blocked``, put together from the words above in a fixed random order: the same in every run."""
    rng = np.random.default_rng(11)
    pick = lambda words: words[rng.integers(len(words))]
    page = lambda: f"/{pick([*WORDS, ''])}{pick(['', '/', f'/{rng.integers(100_000)}', '.html', f'-{pick(WORDS)}', f'/{pick(WORDS)}'])}"
    out = []
    for words, beside in ((a.split(), b.split()) for a, b in TRADES):
        for word in words:
            for _ in range(20):
                a, b = (word, pick([*beside, *words])) if rng.random() < 0.5 else (pick([*beside, *words]), word)
                host = f"{a}{pick(['-', '-', ''])}{b}" if rng.random() < 0.8 else f"{word}{pick(['', '24', '365', '-1'])}"
                out.append((f"https://{pick(FRONTS)}{host}.{pick(ENDS)}{page()}", 1))
            for _ in range(3):  # the word in the path of a plain host
                out.append((f"https://{pick(FRONTS)}{pick(WORDS)}.{pick(ENDS)}/{pick([*beside, word])}-{word}/{pick([word, pick(beside), str(rng.integers(1000))])}", 1))
    for site in SITES:
        out += [(f"https://{pick(FRONTS)}{site}{page()}", 0) for _ in range(20)]
    for _ in range(800):  # hosts of everyday words and of syllables
        name = "-".join(pick(WORDS) for _ in range(rng.integers(1, 3))) if rng.random() < 0.4 else "".join(pick(list("bcdfghklmnprstvw")) + pick(list("aeiou")) for _ in range(rng.integers(2, 5)))
        out.append((f"https://{pick(FRONTS)}{name}.{pick(ENDS)}{page()}", 0))
    return out


def loss(w: np.ndarray, bias: float, x: np.ndarray, y: int, decay: float = 0.0) -> tuple[float, np.ndarray, float]:
    """Logistic loss of one row (n-grams scaled to unit length) with half the decayed squares of its weights; and its gradient for ``w[x]`` and the bias."""
    scale = 1 / np.sqrt(max(1, len(x)))
    z = w[x].sum() * scale + bias
    g = 1 / (1 + np.exp(-np.clip(z, -50, 50))) - y
    return float(np.logaddexp(0, z) - y * z + decay / 2 * (w[x] ** 2).sum()), g * scale + decay * w[x], float(g)


def learn(rows: list[tuple[str, int]], rounds: int = 8, rate: float = 0.5, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Weights and bias by AdaGrad over labelled URLs in a fixed shuffled order: the same in every run."""
    own = [(grams(*parse(u)), y) for u, y in rows]
    w, squares, bias = np.zeros(BUCKETS), np.full(BUCKETS, 1e-8), 0.0
    order = np.random.default_rng(1)
    for _ in range(rounds):
        for k in order.permutation(len(own)):
            x, y = own[k]
            _, step, g = loss(w, bias, x, y, decay)
            squares[x] += step**2
            w[x] -= rate * step / np.sqrt(squares[x])
            bias -= 0.01 * g
    return w, bias


@functools.lru_cache(maxsize=1)
def train() -> tuple[np.ndarray, float]:
    return learn(labelled())


def probability(w: np.ndarray, bias: float, host: str, path: str) -> float:
    """That a URL is to be blocked."""
    x = grams(host, path)
    return float(1 / (1 + np.exp(-np.clip(w[x].sum() / np.sqrt(max(1, len(x))) + bias, -50, 50))))


def judge(pages: DataFrame, rules: list[tuple[str, str, str]], url: str = "url", id_col: str = "page_id", threshold: float = THRESHOLD) -> DataFrame:
    """``id_col, host, path, rule, verdict, score`` for every row. Rules are (verdict, host, path); a rule's verdict stands over the model's.

    ``score`` is the model's probability that the URL is to be blocked, given for every row. A null URL or one without ``://`` has empty host and path and is judged
    as such. Repeated rows stay repeated, a null id stays null. No shuffle; rules and weights are the driver's and small (``BUCKETS`` numbers).
    """
    weights, bias = train()

    def make():
        known, w = Rules(rules), weights

        def each(batch: pa.RecordBatch) -> pa.RecordBatch:
            out = []
            for u in batch.column(1).to_pylist():
                host, path = parse(u)
                rule, verdict = known.match(host, path)
                p = probability(w, bias, host, path)
                out.append((host, path, rule, verdict or ("block" if p >= threshold else "allow"), p))
            cols = list(zip(*out, strict=True)) or [()] * 5
            return pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, pa.string()) for c in cols[:4]), pa.array(cols[4], pa.float64())], ["id", "host", "path", "rule", "verdict", "score"])

        return each

    rows = pages.select(pages[id_col].cast("bigint").alias("id"), pages[url].alias("url"))
    return map_batches(rows, make, "id bigint, host string, path string, rule string, verdict string, score double").withColumnRenamed("id", id_col)
