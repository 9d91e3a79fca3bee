"""Secret scans: candidate strings, and a random forest that removes false positives.

Everything runs in SQL functions, row by row: candidates are cut out of the whole
text with their neighbourhood, turned into features (length, character transitions,
dictionary coverage, path signs, neighbouring words) and voted on by the trees, which
are CASE expressions.  Nothing is shuffled.

The forest is trained on labelled findings, drawn from templates of real secrets
and of what is often mistaken for one; their features come from the same SQL.  The
number of findings is ``FINDINGS``, whatever the corpus' size.

Null or empty text: no candidate; redaction leaves it as it is.  Repeated rows give
repeated findings.  Columns other than doc_id and text are passed on by ``redact``
and ignored by ``findings``.  Long texts are scanned whole.  Candidates do not
overlap: the leftmost one wins.  An empty table gives no rows.
"""

from __future__ import annotations

import base64
import hashlib
import random
import string
import uuid
from functools import cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

FINDINGS = 3000
TREES, DEPTH, LEAST = 15, 6, 8
SECRET_AT = 0.5
CONTEXT = 40
#: Places that a running sum adds to one array before it begins the next.
RUN_LENGTH = 256

#: Words of names and sentences, of keys, and of other long strings.
DICTIONARY = (
    "access account action address admin agent alpha api app application array auth author backup base beta bin block body branch browser buffer build button cache call "
    "cert change check child class client cloud code color column com commit config connection content context control copy core count create data database date debug default "
    "delete demo dev device disk doc document domain dummy edit email enable end entry env error event example export false field file filter find folder foo form format frame "
    "function get global group handler hash head header hello help here home host html http image import index info init input insert install int item java java key label lang "
    "language last length level lib library license line link list load local location log login main manager map master menu message meta method mode model module name "
    "network new next node null number object office open option order org output package page parameter parent password path placeholder point port print private process "
    "product project property public python query read record release remote report request reset resource response result root row run sample save schema script search secret "
    "section select server service session set setting size source src staging start state static status stop string style support system table target task template temp test text "
    "the this time title token tool true type update upload url user username util value version view web widget window with word work write your zone"
).split()
KEY_WORDS = "token|secret|passw(?:or)?d|passwd|pwd|api[_ -]?key|apikey|access[_ -]?key|auth|credential|bearer|private|client[_ -]?key|signature"
HASH_WORDS = "sha-?[0-9]*|md5|commit|checksum|digest|uuid|guid|hash|revision|version|isbn|doi|card|phone|order|invoice|build|etag|fingerprint|example|sample|placeholder|build[_ -]?id|ref"
BIGRAMS = "th he in er an re nd on en at ou ed ha to or it is hi es ng st nt ti se ar al te co de ra et me ea le ve ro ic ne ri la el io ch ma sc om ur ce il si li us no lo ca un em us ie ge ei".split()

RUN = r"(?<![A-Za-z0-9_+/=.-])(?=[A-Za-z_+/=.-]*[0-9])[A-Za-z0-9_+/=.-]{16,}"
BLOCK_KEY = r"-----BEGIN[A-Z ]{0,30}PRIVATE KEY-----"
VALUE = r"(?<=[:=\"' ])(?<=[:=][\"' ]{0,2})(?<=(?i:token|secret|password|passwd|pwd|api_key|apikey|access_key)[\"' ]{0,2}[:=][\"' ]{0,2})[^\s\"'#<>,;]{8,}"
CANDIDATE = f"{BLOCK_KEY}|{VALUE}|{RUN}"


def sql_text(s: str) -> str:
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


#: Name -> SQL over a struct x of cand, left and right.
FEATURES = {
    "length": "cast(least(length(x.cand), 200) as double)",
    "digits": "length(regexp_replace(x.cand, '[^0-9]', '')) / length(x.cand)",
    "uppers": "length(regexp_replace(x.cand, '[^A-Z]', '')) / length(x.cand)",
    "marks": "length(regexp_replace(x.cand, '[A-Za-z0-9]', '')) / length(x.cand)",
    "hex_only": "cast(x.cand rlike '^(?:[0-9a-f]+|[0-9A-F]+)$' as double)",
    "digits_only": "cast(x.cand rlike '^[0-9._-]+$' as double)",
    "transitions": "(length(regexp_replace(x.cand, '(?<=[a-z])(?=[^a-z])|(?<=[A-Z])(?=[^A-Z])|(?<=[0-9])(?=[^0-9])', '\\u0001')) - length(x.cand)) / length(x.cand)",
    "bigrams": "(length(regexp_replace(lower(x.cand), '(?={bigrams})', '\\u0001')) - length(x.cand)) / length(x.cand)",
    "longest_letters": "cast(coalesce(array_max(transform(regexp_extract_all(x.cand, '[A-Za-z]+', 0), w -> length(w))), 0) as double)",
    "distinct": "size(array_distinct(split(x.cand, ''))) / least(length(x.cand), 40)",
    "repeats": "(length(regexp_replace(x.cand, '(.)(?=\\\\1)', '\\u0001\\u0001')) - length(x.cand)) / length(x.cand)",
    "dictionary": "1 - length(regexp_replace(lower(x.cand), '{words}', '')) / length(x.cand)",
    "path": "cast(x.cand rlike '^[./~]|/[A-Za-z_.-]+/|[.](?:py|js|json|html?|css|png|jpe?g|gif|txt|md|java|go|rs|xml|ya?ml|com|org|net|io)$' as double) + cast(x.left rlike '(?:://|[/\\\\\\\\.@])$' as double)",
    "uuid": "cast(x.cand rlike '^[0-9A-Fa-f]{8}(?:-[0-9A-Fa-f]{4}){3}-[0-9A-Fa-f]{12}$' as double)",
    "known_form": "cast(x.cand rlike '^(?:AKIA|ASIA)[A-Z0-9]{16}$|^gh[pousr]_[A-Za-z0-9]{30,}|^xox[abprs]-|^eyJ[A-Za-z0-9_-]{8,}|^sk[-_](?:live|test|proj)?|^AIza|^glpat-|PRIVATE KEY' as double)",
    "key_near": "cast(lower(x.left) rlike '(?:{keys})[^\\n]{0,14}$' as double)",
    "hash_near": "cast(lower(x.left) rlike '(?:^|[^a-z])(?:{hashes})[^\\n]{0,10}$' as double)",
    "assigned": "cast(x.left rlike '[:=] {0,2}[\"\\']?$' as double)",
    "quoted": "cast(x.left rlike '[\"\\']$' and x.right rlike '^[\"\\']' as double)",
}
_FILL = {"{bigrams}": "|".join(dict.fromkeys(BIGRAMS)), "{words}": "|".join(sorted(set(DICTIONARY), key=lambda w: (-len(w), w))), "{keys}": KEY_WORDS, "{hashes}": HASH_WORDS}


def features_sql() -> str:
    out = []
    for k, v in FEATURES.items():
        for a, b in _FILL.items():
            v = v.replace(a, b)
        out.append(f"'{k}', cast({v} as double)")
    return f"named_struct({', '.join(out)})"


def labelled_findings(n: int = FINDINGS, seed: int = 3) -> list[tuple[str, str, str, int]]:
    """(left, candidate, right, label) from templates; half of them secrets."""
    r = random.Random(seed)
    pick = lambda alphabet, k: "".join(r.choices(alphabet, k=k))
    hexa, b62 = "0123456789abcdef", string.ascii_letters + string.digits
    word = lambda: r.choice(DICTIONARY)
    say = lambda: " ".join(word() for _ in range(r.randint(1, 5)))
    sep = lambda: r.choice([" = ", "=", ": ", ":", " := ", '": "', " => "])
    quote = lambda: r.choice(['"', "'", "", '"'])

    def secret() -> tuple[str, str, str]:
        q, name = quote(), r.choice(["token", "secret", "api_key", "apikey", "access_key", "password", "passwd", "auth_token", "client_secret", "AUTH", "private_key", "credential"])
        name = r.choice([name, name.upper(), name.title()])
        kind = r.randrange(9)
        body = [
            lambda: pick(hexa, r.choice([32, 40, 48, 64])), lambda: pick(b62, r.randint(20, 44)), lambda: pick(b62 + "+/", r.randint(24, 60)) + r.choice(["", "=", "=="]),
            lambda: "AKIA" + pick(string.ascii_uppercase + string.digits, 16), lambda: r.choice(["ghp_", "gho_", "ghs_"]) + pick(b62, 36), lambda: "eyJ" + pick(b62, 20) + "." + pick(b62, 30) + "." + pick(b62 + "-_", 32),
            lambda: pick(b62 + "!@%^&*", r.randint(10, 20)), lambda: r.choice(["sk_live_", "sk-", "xoxb-", "AIza"]) + pick(b62, 32), lambda: pick(hexa, r.choice([32, 40, 64])).upper(),
        ][kind]()
        if kind in (3, 4, 5, 7) and r.random() < 0.4:
            return say() + " ", body, " " + say()
        if kind == 5 and r.random() < 0.5:
            return "Authorization: Bearer ", body, ""
        return f"{say()} {name}{sep()}{q}", body, q + r.choice(["", " ", "\n", "###", "!!", ","]) + say()

    def other() -> tuple[str, str, str]:
        q, kind = quote(), r.randrange(14)
        if kind == 0:
            return f"{say()} {r.choice(['commit', 'sha1', 'md5', 'checksum', 'digest', 'sha256', 'revision', 'hash'])}{r.choice([' ', ': ', '=', ' = '])}{q}", pick(hexa, r.choice([32, 40, 64])), q + " " + say()
        if kind == 1:
            return say() + r.choice([" ", " id=", ": "]), str(uuid.UUID(int=r.getrandbits(128))), " " + say()
        if kind == 2:
            return say() + r.choice([" ", " /", " https://"]), "/".join(word() for _ in range(r.randint(3, 6))) + str(r.randint(0, 99)) + r.choice([".py", ".html", ".png", "", ".json"]), " " + say()
        if kind == 3:
            return say() + " ", word() + "".join(w.title() for w in (word(), word(), word())) + str(r.randint(0, 999)), r.choice(["(", " ", "."]) + say()
        if kind == 4:
            return r.choice([say() + " ", "card ", "phone ", "isbn ", "order ", "\n"]), pick(string.digits, r.randint(16, 19)), " " + say()
        if kind == 5:
            name = r.choice(["token", "secret", "api_key", "password"])
            return f"{name}{sep()}{q}", r.choice(["x" * r.randint(12, 30) + "1", f"your_{word()}_{name}_here_1", "example_" + word() + "_0000000", "1234567890123456", "0" * 20, "changeme_please_1", "abcd1234abcd1234", "aaaa1111bbbb2222", "<" + word() + "123456789>"]), q + " " + say()
        if kind == 6:
            return r.choice(["base64,", "src=" + q, say() + " "]), base64.b64encode(bytes(word() * 3 + " " + say(), "utf8")).decode()[:40] + "0", q
        if kind == 7:
            return say() + " ", "_".join(word() for _ in range(r.randint(2, 4))) + "_" + str(r.randint(1, 2000)), " " + say()
        if kind == 8:
            return say() + " ", "-".join([*(word() for _ in range(r.randint(2, 5))), str(r.randint(1, 30000))]), r.choice([".", " ", "\n"]) + say()
        if kind == 9:
            return say() + " ", r.choice(["=-_"]) * r.randint(16, 40) + str(r.randint(0, 9)), "\n" + say()
        if kind == 10:
            return r.choice(["version ", "build ", say() + " "]), ".".join(str(r.randint(0, 5000)) for _ in range(r.randint(4, 7))), " " + say()
        if kind == 11:
            return say() + " ", "".join(r.choice(BIGRAMS) for _ in range(r.randint(8, 14))) + str(r.randint(0, 99)), " " + say()
        if kind == 12:
            return f"{r.choice(['name', 'path', 'value', 'title', 'url', 'class'])}{sep()}{q}", "-".join(word() for _ in range(4)) + str(r.randint(0, 9)), q + " " + say()
        return f"{r.choice(['date', 'time', 'at', 'range'])} ", f"20{r.randint(10, 29)}-{r.randint(1, 12):02}-{r.randint(1, 28):02}_{r.randint(0, 23):02}-{r.randint(0, 59):02}-{r.randint(0, 59):02}", " " + say()

    rows = [(*(secret() if i % 2 else other()), i % 2) for i in range(n)]
    return [(a[-CONTEXT:], c, b[:CONTEXT], y) for a, c, b, y in rows]


def grow(x: np.ndarray, y: np.ndarray, r: np.random.Generator, depth: int) -> dict | float:
    """One tree by Gini gain over a random third of the features at each node."""
    p = float(y.mean()) if len(y) else 0.5
    if depth == 0 or len(y) < 2 * LEAST or p in (0.0, 1.0):
        return (y.sum() + 0.5) / (len(y) + 1)
    best = (1e-9, None, None)
    for f in r.permutation(x.shape[1])[: max(1, x.shape[1] // 3)]:
        order = np.argsort(x[:, f], kind="stable")
        v, t = x[order, f], np.cumsum(y[order])
        cut = np.flatnonzero(v[1:] > v[:-1] + 1e-12) + 1
        cut = cut[(cut >= LEAST) & (cut <= len(v) - LEAST)]
        if not len(cut):
            continue
        n, a = len(v), t[cut - 1]
        pl, pr = a / cut, (t[-1] - a) / (n - cut)
        gain = p * (1 - p) - (cut * pl * (1 - pl) + (n - cut) * pr * (1 - pr)) / n
        k = int(np.argmax(gain))
        if gain[k] > best[0]:
            best = (gain[k], f, (v[cut[k]] + v[cut[k] - 1]) / 2)
    if best[1] is None:
        return (y.sum() + 0.5) / (len(y) + 1)
    left = x[:, best[1]] <= best[2]
    return {"f": int(best[1]), "at": float(best[2]), "yes": grow(x[left], y[left], r, depth - 1), "no": grow(x[~left], y[~left], r, depth - 1)}


def tree_sql(node: dict | float, names: list[str], of: str = "f") -> str:
    if isinstance(node, dict):
        return f"CASE WHEN {of}.{names[node['f']]} <= {node['at']!r}D THEN {tree_sql(node['yes'], names, of)} ELSE {tree_sql(node['no'], names, of)} END"
    return f"{float(node)!r}D"


def finding_features(spark: SparkSession, rows: list[tuple[str, str, str, int]]) -> tuple[np.ndarray, np.ndarray]:
    df = spark.createDataFrame(rows, "left string, cand string, right string, label int").coalesce(1)
    got = df.select(F.struct("left", "cand", "right").alias("x"), "label").select(F.expr(features_sql()).alias("f"), "label").collect()
    return np.array([list(g[0]) for g in got], float), np.array([g[1] for g in got], float)


_forests: dict[int, list] = {}


def forest(spark: SparkSession, n: int = FINDINGS) -> list[dict | float]:
    """Trees on bootstrap samples of the labelled findings; grown once, always the same."""
    if n not in _forests:
        x, y = finding_features(spark, labelled_findings(n))
        out = []
        for i in range(TREES):
            r = np.random.default_rng(1000 + i)
            at = r.integers(0, len(y), len(y))
            out.append(grow(x[at], y[at], r, DEPTH))
        _forests[n] = out
    return _forests[n]


def forest_sql(trees: list[dict | float]) -> str:
    names = list(FEATURES)
    return f"(({' + '.join(tree_sql(t, names) for t in trees)}) / {len(trees)})"


@cache
def _pattern() -> str:
    return sql_text(CANDIDATE)


def with_findings(docs: DataFrame, n: int = FINDINGS) -> DataFrame:
    """docs plus ``__found``: array<struct<start, cand, p>> of every candidate, in text order.

    The text is cut at its candidates once; a piece's end is the left neighbourhood,
    the next piece's beginning the right one.
    """
    trees = forest_sql(forest(docs.sparkSession, n))
    rx = _pattern()
    out = docs.withColumn("__cands", F.expr(f"CASE WHEN text RLIKE {rx} THEN regexp_extract_all(text, {rx}, 0) ELSE array() END"))
    out = out.withColumn("__parts", F.expr(f"CASE WHEN size(__cands) > 0 THEN split(text, {rx}, -1) ELSE array() END"))
    # Arrays meet at the top, never inside a lambda: what a lambda names may be computed again for each element.
    # One running sum over the pieces and candidates, kept in runs so that adding a place copies few others.
    starts = f"""aggregate(
        zip_with(slice(__parts, 1, size(__cands)), __cands, (s, c) -> named_struct('s', length(s), 'c', length(c))),
        named_struct('sum', 0L, 'run', CAST(array() AS array<bigint>), 'runs', CAST(array() AS array<array<bigint>>)),
        (a, x) -> named_struct(
            'sum', a.sum + x.s + x.c,
            'run', CASE WHEN size(a.run) < {RUN_LENGTH} THEN concat(a.run, array(a.sum + x.s)) ELSE array(a.sum + x.s) END,
            'runs', CASE WHEN size(a.run) < {RUN_LENGTH} THEN a.runs ELSE concat(a.runs, array(a.run)) END),
        a -> flatten(concat(a.runs, array(a.run))))"""
    near = f"""zip_with(
        zip_with(__starts, __cands, (n, c) -> named_struct('start', n, 'cand', c)),
        zip_with(slice(__parts, 1, size(__cands)), slice(__parts, 2, size(__cands)), (s, e) -> named_struct('left', right(s, {CONTEXT}), 'right', left(e, {CONTEXT}))),
        (x, y) -> named_struct('start', x.start, 'cand', x.cand, 'left', y.left, 'right', y.right))"""
    out = out.withColumn("__starts", F.expr(starts))
    out = out.withColumn("__found", F.expr(near))
    out = out.withColumn("__found", F.expr(f"transform(__found, x -> named_struct('start', x.start, 'cand', x.cand, 'f', {features_sql()}))"))
    return out.withColumn("__found", F.expr(f"transform(__found, z -> named_struct('start', z.start, 'cand', z.cand, 'p', transform(array(z.f), f -> {trees})[0]))"))


def findings(docs: DataFrame, n: int = FINDINGS) -> DataFrame:
    """doc_id, start, length, digest (SHA-256 of the string), p, secret: every candidate of every row."""
    # the plain explode would infer a filter that computes the whole array again, twice
    got = with_findings(docs.select("doc_id", "text"), n).select("doc_id", F.explode_outer("__found").alias("x")).where("x IS NOT NULL")
    return got.select("doc_id", "x.start", F.length("x.cand").cast("long").alias("length"), F.sha2("x.cand", 256).alias("digest"), "x.p", (F.col("x.p") >= SECRET_AT).alias("secret"))


def redact(docs: DataFrame, mask: str = "[secret]", n: int = FINDINGS) -> DataFrame:
    """The rows with every secret replaced by ``mask``; n_chars, if there, follows the new text."""
    names = docs.columns
    out = with_findings(docs, n)
    kept = f"concat_ws('', transform(__parts, (s, i) -> CASE WHEN i = 0 THEN s WHEN __found[i - 1].p >= {SECRET_AT}D THEN concat({sql_text(mask)}, s) ELSE concat(__found[i - 1].cand, s) END))"
    out = out.withColumn("text", F.expr(f"CASE WHEN exists(__found, z -> z.p >= {SECRET_AT}D) THEN {kept} ELSE text END"))
    if "n_chars" in names:
        out = out.withColumn("n_chars", F.expr(f"CASE WHEN exists(__found, z -> z.p >= {SECRET_AT}D) THEN cast(length(text) as bigint) ELSE n_chars END"))
    return out.select(*names)


def digest_of(text: str) -> str:
    return hashlib.sha256(text.encode()).hexdigest()
