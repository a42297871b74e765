"""Secret scans: patterns, and a battery of randomness tests with length-aware control of false discoveries.

A token of letters, digits and symbols gets the smallest alphabet that holds it. If it were drawn evenly from that alphabet,
its chi-squared statistic, its number of runs above and below the middle symbol and the correlation of neighbours would each
have a known law; the three p-values are combined. Random tokens spread evenly over [0, 1], written ones gather near 0. For each
alphabet and class of length, over all documents, the evenly spread part is estimated from the upper half, and the lowest
threshold is taken at which the others stay a small share of what passes. Classes of few tokens are judged together.

A run of such characters is also taken apart at its separators, so a key inside a path or an address is tested by itself.
"""

from __future__ import annotations

import hashlib
import math
import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spellgraph.llm import batches as B
from spellgraph.session import materialize

# Fixed patterns, in the order in which kinds are listed.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]{16,}")
HEX = re.compile(r"[0-9a-f]{24,}")
LEAST_ASSIGNED = 6
KINDS = ("assign", "access", "hex", "random")

#: Characters of a candidate token, and its least length.
LEAST = 12
TOKEN = re.compile(rf"[A-Za-z0-9+/_-]{{{LEAST},}}={{0,2}}")
#: Parts of a token, each tested beside the whole: by the separators of paths, of names, and by all of them.
PARTS = [re.compile(rf"[{c}]{{{LEAST},}}={{0,2}}") for c in ("A-Za-z0-9_-", "A-Za-z0-9+/", "A-Za-z0-9")]
#: Alphabets by name, smallest first; a token needs a digit and a letter.
ALPHABETS = {
    "hex": "0123456789abcdef",
    "HEX": "0123456789ABCDEF",
    "base32": "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567",
    "base36": "0123456789abcdefghijklmnopqrstuvwxyz",
    "BASE36": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ",
    "base62": "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "base64": "+/0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz",
    "base64url": "-0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ_abcdefghijklmnopqrstuvwxyz",
}
_SETS = [(name, frozenset(a), {c: k for k, c in enumerate(a)}) for name, a in ALPHABETS.items()]
#: Accepted share of tokens that aren't random among those that pass, and cells into which p-values are counted.
FALSE_SHARE, CELLS = 0.05, 64
#: Lower ends of the length classes.
LENGTHS = (12, 16, 20, 24, 32, 40, 64, 128)
#: A class of fewer tokens is sparse: all sparse ones share a threshold.
SPARSE = 64


def base_spans(text: str) -> list[tuple[str, int, int]]:
    """(kind, start, end) of the pattern matches: leftmost, non-overlapping within a kind, failing ones dropped."""
    out = []
    low = text.lower()
    if any(w in low for w in ("password", "passwd", "secret", "token", "api_key", "apikey")):
        out += [("assign", m.start(), m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= LEAST_ASSIGNED]
    if "AKIA" in text:
        out += [("access", m.start(), m.end()) for m in ACCESS.finditer(text)]
    out += [("hex", m.start(), m.end()) for m in HEX.finditer(text)]
    return out


def encoding(token: str) -> str | None:
    """Name of the smallest alphabet that holds the token, padding aside; None where it lacks letters or digits."""
    seen = set(token.rstrip("="))
    if not any(c.isdigit() for c in seen) or not any(c.isalpha() for c in seen):
        return None
    return next((name for name, chars, _ in _SETS if seen <= chars), None)


def _normal_tail(z: float) -> float:
    return 0.5 * math.erfc(z / math.sqrt(2))


def battery(token: str, name: str) -> tuple[float, float, float]:
    """p-values under even random choice from the alphabet: chi-squared (upper tail), runs and serial correlation (two tails)."""
    rank = next(r for n, _, r in _SETS if n == name)
    x = np.array([rank[c] for c in token.rstrip("=")])
    n, k = len(x), len(rank)
    counts = np.bincount(x, minlength=k)
    chi = float((counts.astype(float) ** 2).sum() * k / n - n)
    # moments of the statistic for small counts, matched by a scaled chi-squared law (cube-root normal form)
    mean, var = k - 1.0, 2.0 * (k - 1) * (n - 1) / n
    scale, df = var / (2 * mean), 2 * mean * mean / var
    z = ((max(chi, 0.0) / scale / df) ** (1 / 3) - (1 - 2 / (9 * df))) / math.sqrt(2 / (9 * df))
    p_chi = _normal_tail(z)
    above = x >= k / 2
    n1, n0 = int(above.sum()), n - int(above.sum())
    runs = 1 + int((above[1:] != above[:-1]).sum())
    if n1 and n0:
        expected = 1 + 2 * n1 * n0 / n
        spread = max(2.0 * n1 * n0 * (2 * n1 * n0 - n) / (n * n * (n - 1)), 1e-9)
        p_runs = math.erfc(abs(runs - expected) / math.sqrt(2 * spread))
    else:
        p_runs = 2.0 ** (1 - n)
    c = x - x.mean()
    total = float((c * c).sum())
    r = float((c[1:] * c[:-1]).sum()) / total if total else 1.0
    p_serial = math.erfc(abs(r + 1 / n) * math.sqrt(n) / math.sqrt(2))
    return p_chi, p_runs, p_serial


def combined(ps: tuple[float, float, float]) -> float:
    """Fisher's combination of three p-values."""
    half = -sum(math.log(max(p, 1e-300)) for p in ps)
    return min(1.0, math.exp(-half) * (1 + half + half * half / 2))


def length_class(n: int) -> int:
    return max((k for k in LENGTHS if k <= n), default=LENGTHS[0])


def candidates(text: str) -> list[tuple[int, int, str, int, int]]:
    """(start, end, encoding, length class, cell of the combined p-value) of the tokens that the battery takes, and of their parts."""
    out = []
    for m in TOKEN.finditer(text):
        spans = {m.span(), *(x.span() for part in PARTS for x in part.finditer(text, *m.span()))}
        for lo, hi in sorted(spans):
            token = text[lo:hi]
            name = encoding(token)
            if name:
                out.append((lo, hi, name, length_class(len(token)), min(CELLS - 1, int(combined(battery(token, name)) * CELLS))))
    return out


_FOUND = pa.struct([("s", pa.int64()), ("e", pa.int64()), ("alphabet", pa.string()), ("length", pa.int32()), ("cell", pa.int32())])
_SPAN = pa.struct([("kind", pa.string()), ("s", pa.int64()), ("e", pa.int64())])


def scan(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row: doc_id, base (spans of the patterns) and found (tokens with the cell of their p-value). Null text is empty."""

    def run(stream):
        for batch in stream:
            for part, texts in B.pieces(batch):
                base = [[{"kind": k, "s": s, "e": e} for k, s, e in base_spans(t or "")] for t in texts]
                found = [[dict(zip(("s", "e", "alphabet", "length", "cell"), c)) for c in candidates(t or "")] for t in texts]
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(base, pa.list_(_SPAN)), pa.array(found, pa.list_(_FOUND))], ["doc_id", "base", "found"])

    schema = "doc_id long, base array<struct<kind: string, s: long, e: long>>, found array<struct<s: long, e: long, alphabet: string, length: int, cell: int>>"
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, schema)


def thresholds(scanned: DataFrame) -> DataFrame:
    """(alphabet, length, cell): the lowest cell from which tokens pass. Tables of at most alphabets x lengths x CELLS rows.

    In a class, tokens above the middle estimate how many random ones each cell holds; what a tail of cells holds beyond that
    counts as false. Sparse classes are one group; a class of whose group nothing passes has CELLS.
    """
    t = scanned.select(F.explode("found").alias("f")).groupBy("f.alphabet", "f.length", "f.cell").agg(F.count("*").alias("n"))
    few = F.sum("n").over(Window.partitionBy("alphabet", "length")) < SPARSE
    t = t.withColumn("g", F.when(few, "sparse").otherwise(F.concat_ws(":", "alphabet", "length")))
    classes = t.select("alphabet", "length", "g").distinct()
    t = t.groupBy("g", "cell").agg(F.sum("n").alias("n"))
    group = Window.partitionBy("g")
    t = t.withColumn("even", F.sum(F.when(F.col("cell") >= CELLS // 2, F.col("n")).otherwise(0)).over(group) / (CELLS - CELLS // 2))
    t = t.withColumn("passing", F.sum("n").over(group.orderBy(F.desc("cell"))))
    false = F.greatest(F.lit(0.0), F.col("passing") - F.col("even") * (CELLS - F.col("cell")))
    least = t.where((false <= FALSE_SHARE * F.col("passing")) & (F.col("cell") >= 1)).groupBy("g").agg(F.min("cell").alias("least"))
    return classes.join(least, "g", "left").select("alphabet", "length", F.coalesce("least", F.lit(CELLS)).alias("least"))


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row of docs: doc_id, n_assign, n_access, n_hex, base_sha256, spans (all, joined), n_random.

    Null and empty texts have no spans; repeated rows are reported each; other columns aren't read. Spans of the battery that
    lie inside a pattern's span, or inside another that passes, are left out. Scan results, without texts, are written once to the shared folder.
    """
    scanned = materialize(scan(docs, id_col, text), "secrets")
    least = thresholds(scanned)
    limits = least.agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws(":", "alphabet", "length").alias("k"), F.col("least").alias("v")))).alias("limits"))
    d = scanned.crossJoin(F.broadcast(limits))  # one row
    passing = F.filter("found", lambda f: f["cell"] >= F.coalesce(F.element_at("limits", F.concat_ws(":", f["alphabet"], f["length"])), F.lit(CELLS)))
    d = d.withColumn("passing", passing)
    wider = lambda f: F.exists("passing", lambda o: (o["s"] <= f["s"]) & (f["e"] <= o["e"]) & (o["e"] - o["s"] > f["e"] - f["s"]))
    new = F.filter("passing", lambda f: ~F.exists("base", lambda b: (b["s"] <= f["s"]) & (f["e"] <= b["e"])) & ~wider(f))
    d = d.withColumn("random", F.transform(new, lambda f: F.struct(F.lit("random").alias("kind"), f["s"].alias("s"), f["e"].alias("e"))))

    def joined(spans):
        order = F.array(*map(F.lit, KINDS))
        keyed = F.array_sort(F.transform(spans, lambda b: F.struct(b["s"].alias("s"), F.array_position(order, b["kind"]).alias("k"), b["e"].alias("e"), b["kind"].alias("kind"))))
        return F.array_join(F.transform(keyed, lambda b: F.concat_ws(":", b["kind"], b["s"], b["e"])), ",")

    count = lambda kind: F.size(F.filter("base", lambda b: b["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return d.select("doc_id", count("assign"), count("access"), count("hex"), F.sha2(joined(F.col("base")).cast("binary"), 256).alias("base_sha256"), joined(F.concat("base", "random")).alias("spans"), F.size("random").cast("long").alias("n_random"))


def base_digest(text: str | None) -> str:
    """base_sha256 of one text, for tests and single use."""
    spans = sorted(base_spans(text or ""), key=lambda x: (x[1], KINDS.index(x[0])))
    return hashlib.sha256(",".join(f"{k}:{s}:{e}" for k, s, e in spans).encode()).hexdigest()


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    """op2: all documents."""
    return find_secrets(spark.read.parquet(f"{sf_dir}/documents.parquet"))
