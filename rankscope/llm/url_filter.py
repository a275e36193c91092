"""URL filter: rules on host and path, and for the rest a logistic regression on hashed character n-grams."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The rules in force: host, path, verdict. Fixed values.
RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]
#: Words of hosts and paths of the small labelled table, of everyday language. Fixed values.
UNWANTED = (
    "casino poker roulette blackjack jackpot lottery betting bets wager slots prize winner bonus viagra pills pharma diet cheap replica loans payday "
    "porn sex xxx adult escort nude cams spam clickbait linkfarm adserver ads tracker popunder banner warez keygen cracked torrent malware phishing"
).split()
WANTED = (
    "library school university museum gazette news weather recipes garden history science physics chemistry biology algebra music orchestra theatre film travel "
    "railway airport maps council government health hospital sports football tennis chess books poetry language grammar dictionary encyclopedia forum community photo "
    "camera art design architecture engineering software database network energy climate ocean mountain forest animals birds horses market economy court family kitchen "
    "coffee bread house furniture bicycle astronomy geology village river island festival holiday magazine letters notes archive help support shop"
).split()
BITS = 16
GRAMS = (3, 4, 5)
#: Labelled URLs at most, as the model is fitted on the driver; and rules, which are one expression. More of either is an error.
LIMIT, RULE_LIMIT = 5_000, 1_000


def labelled_urls() -> list[tuple[str, int]]:
    """The small labelled table: hosts of one and two words of a kind, each under one path; 1 is unwanted.

    A host stands in it once, so that a split of rows is a split of hosts.
    """
    out = []
    for label, words in ((1, UNWANTED), (0, WANTED)):
        n = len(words)
        for i, w in enumerate(words):
            for j, step in enumerate((0, 5, 11, 17)):
                v, tld, sub = words[(i + step) % n], ("com", "net", "org")[(i + j) % 3], ("", "www.", "blog.", "m.")[(i + 2 * j) % 4]
                host = f"{sub}{w if v == w else w + ('-' if (i + j) % 2 else '') + v}.{tld}"
                page = words[(3 * i + 7 * j) % n] if j % 2 else str(37 * i + j)
                out.append((f"https://{host}/{('en', 'fr', 'de', 'es')[(i + j) % 4]}/{page}{('', '.html', '/', '?page=2&ref=x')[(i + j) % 4]}", label))
    return out


def host_of(url: Column) -> Column:
    """After the first `://` up to `/`, `?`, `#` or the end, A-Z in lower case; else empty."""
    return F.translate(F.coalesce(F.regexp_extract(url, r"^(?s).*?://([^/?#]*)", 1), F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"^(?s).*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def matched(host: Column, path: Column, rules: list[tuple[str, str, str]], give: int) -> Column:
    """Of the longest rule that fits: its text (give 0) or verdict (1); null where none does. Ties go to the first by text."""
    out: Column | None = None
    for h, p, verdict in sorted(rules, key=lambda r: (-len(r[0] + r[1]), r[0] + r[1])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        value = F.lit(h + p if give == 0 else verdict)
        out = F.when(fits, value) if out is None else out.when(fits, value)
    return F.lit(None).cast("string") if out is None else out


def split_url(url: str) -> tuple[str, str]:
    m = re.match(r"(?s).*?://([^/?#]*)([^?#]*)", url)
    return (re.sub("[A-Z]", lambda c: c[0].lower(), m[1]), m[2]) if m else ("", "")


def slots(text: str, side: str) -> list[int]:
    """Hashed n-grams of one side of a URL with its edges marked."""
    t = f"{side}^{text}$"
    return [xxhash.xxh3_64_intdigest(f"{side}{t[i : i + n]}") & ((1 << BITS) - 1) for n in GRAMS for i in range(1, len(t) - n + 1)]


def fit(labelled: list[tuple[str, int]], steps: int = 400, rate: float = 0.5, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Weights and intercept by full gradient steps; the same table gives the same model."""
    if len(labelled) > LIMIT:
        raise ValueError(f"the labelled table holds {len(labelled)} rows; at most {LIMIT} are fitted")
    w, b = np.zeros(1 << BITS), 0.0
    if not labelled:
        return w, b
    hot = [slots(h, "h") + slots(p, "p") for h, p in (split_url(u) for u, _ in labelled)]
    row, col = np.repeat(np.arange(len(hot)), [len(x) for x in hot]), np.concatenate([np.array(x, int) for x in hot])
    scale = 1 / np.sqrt(np.maximum(np.bincount(row, minlength=len(hot)), 1))
    y = np.array([label for _, label in labelled], float)
    for _ in range(steps):
        z = np.bincount(row, w[col], len(hot)) * scale + b
        g = (1 / (1 + np.exp(-z)) - y) / len(y)
        w -= rate * 20 * (np.bincount(col, (g * scale)[row], len(w)) + decay * w)
        b -= rate * g.sum()
    return w, b


def chance(w: np.ndarray, b: float, host: str, path: str) -> float:
    at = slots(host, "h") + slots(path, "p")
    return float(1 / (1 + np.exp(-(w[at].sum() / max(len(at), 1) ** 0.5 + b))))


def judge(pages: DataFrame, rules: list[tuple[str, str, str]] = RULES, labelled: list[tuple[str, int]] | None = None, limit: float = 0.5) -> DataFrame:
    """page_id, host, path, rule, verdict, p_block for each row of pages.

    Null URLs and those without `://` have an empty host and path; they are judged by the model
    like any other, as their n-grams are those of empty sides. Repeated rows stay; only page_id
    and url are read. Letters and n-grams that the labelled table lacks have no weight, so that an
    unknown host gets about the verdict of the intercept.
    """
    if len(rules) > RULE_LIMIT:
        raise ValueError(f"more than {RULE_LIMIT} rules do not fit one expression; split the table by domain")
    held = pages.sparkSession.sparkContext.broadcast(fit(labelled_urls() if labelled is None else labelled))  # 2**BITS weights

    def kernel(batches: Iterator):
        import pyarrow as pa

        w, b = held.value
        sums: dict[tuple[str, str], tuple[float, int]] = {}

        def part(text: str, side: str) -> tuple[float, int]:
            key = (side, text)
            if key not in sums:
                if len(sums) > 200_000:
                    sums.clear()
                at = slots(text, side)
                sums[key] = float(w[at].sum()), len(at)
            return sums[key]

        for batch in batches:
            p = []
            for h, q in zip(batch.column("host").to_pylist(), batch.column("path").to_pylist(), strict=True):
                (x, n), (y, m) = part(h, "h"), part(q, "p")
                p.append(1 / (1 + np.exp(-((x + y) / max(n + m, 1) ** 0.5 + b))))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(p, pa.float64())], [*batch.schema.names, "p_block"])

    split = pages.select("page_id", host_of(pages["url"]).alias("host"), path_of(pages["url"]).alias("path"))
    scored = split.mapInArrow(kernel, f"page_id {split.schema['page_id'].dataType.simpleString()}, host string, path string, p_block double")
    h, p = F.col("host"), F.col("path")
    return scored.select("page_id", "host", "path", matched(h, p, rules, 0).alias("rule"), F.coalesce(matched(h, p, rules, 1), F.when(F.col("p_block") >= limit, "block").otherwise("allow")).alias("verdict"), "p_block")
