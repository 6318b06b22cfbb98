"""Operator 5 [native]: secret scans with a random forest over findings, DataFrame functions only.

Candidates are runs of 16 or more token characters, with up to two '=' only as trailing padding.  Each has features of its length, its character
classes and their transitions, its coverage by dictionary words, path-like surroundings and the neighbouring
words.  A random forest, trained on labelled findings, tells secrets from look-alikes (digests, identifiers,
numbers, paths); its trees are turned into one SQL expression, so scanning and redaction are projections.

Null or empty text: no findings, left as it is.  Repeated rows: findings each.  Null doc_id: kept as null.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from nestsearch.llm import common as C

CANDIDATE = r"(?<![A-Za-z0-9_+/-])[A-Za-z0-9_+/-]{16,}(?:={1,2}(?![A-Za-z0-9_+/=-]))?"
LEFT, RIGHT = 40, 12
REDACTED = "[SECRET]"
#: Words that identifiers and paths are made of, and words that stand next to secrets or look-alikes.
WORDS = "account address article asset author backup build cache change class client commit config content count country create data date default delete detail device document download error event export false field file filter final first format group handler height image import index info input item label large last layout length level line link list local main manager max menu message method min model module month name new node note number object offset old option order output page parent path photo post price primary product profile public query read record release report request result role root row sample schema script search section server service session setting size small source start state status step story style summary system table test text thumb time title total true type update upload user value version video view week width window word year".split()
SECRET_WORDS = "(token|secret|passw(or)?d|pwd|api.?key|apikey|auth|authorization|bearer|credential|private.?key|access.?key|client.?secret)"
PLAIN_WORDS = "(sha1|sha256|sha|md5|commit|digest|checksum|uuid|guid|hash|etag|order|phone|tel|card|iban|isbn|invoice|tracking|serial|revision|version|id|no|nr|ref)"
FEATURES = ("size", "digits", "uppers", "lowers", "marks", "turns", "kinds", "hexes", "worded", "pathlike", "secretword", "plainword", "assigned", "quoted", "named")
TREES, DEPTH, FINDINGS, CUT = 15, 6, 6000, 0.5


def feature_columns(c: Column, left: Column, right: Column) -> dict[str, Column]:
    """Numeric features of a candidate and its surroundings."""
    size = F.length(c).cast("double")
    part = lambda pattern: F.regexp_count(c, F.lit(pattern)) / size
    near = F.lower(left)
    flag = lambda x: F.when(x, 1.0).otherwise(0.0)
    return {
        "size": size,
        "digits": part("[0-9]"),
        "uppers": part("[A-Z]"),
        "lowers": part("[a-z]"),
        "marks": part("[^A-Za-z0-9]"),
        "turns": F.regexp_count(c, F.lit("(?<=[a-z])(?=[^a-z])|(?<=[A-Z])(?=[^A-Z])|(?<=[0-9])(?=[^0-9])")) / size,
        "kinds": F.size(F.array_distinct(F.split(c, ""))) / size,
        "hexes": flag(c.rlike("^([0-9a-f]+|[0-9A-F]+)$")),
        "worded": F.lit(1.0) - F.length(F.regexp_replace(F.lower(c), "(" + "|".join(WORDS) + ")", "")) / size,
        "pathlike": flag(near.rlike(r"(://[^\s?]*|[/\\.])$") | right.rlike(r"^[/.][a-z]") | c.contains("/")),
        "secretword": flag(near.rlike(SECRET_WORDS + r"[^a-z]{0,6}$")),
        "plainword": flag(near.rlike("(^|[^a-z])" + PLAIN_WORDS + r"[^a-z]{0,6}$")),
        "assigned": flag(left.rlike(r"[=:]\s*[\"']?$")),
        "quoted": flag(left.rlike("[\"']$") & right.rlike("^[\"']")),
        "named": flag(right.rlike("^[\"']?\\s*[:=]")),
    }


def labelled_findings(spark: SparkSession, rows: int = FINDINGS) -> DataFrame:
    """Labelled findings (candidate, left, right, label), made from fixed templates and hashed ids."""
    i = F.col("id")
    salt = lambda s: F.sha2(F.concat(F.lit(s), i.cast("string")), 256)
    pick = lambda s, *words: F.element_at(F.array(*map(F.lit, words)), (F.pmod(F.xxhash64(F.lit(s), i), F.lit(len(words))) + 1).cast("int"))
    length = lambda s, lo, hi: (F.pmod(F.xxhash64(F.lit(s), i), F.lit(hi - lo + 1)) + lo).cast("int")
    hexed, mixed = salt("h"), F.translate(F.base64(F.unhex(salt("m"))), "+/=", "xyz")
    digits = F.regexp_replace(F.concat(salt("d"), salt("e")), "[^0-9]", "")
    word = lambda s: pick(s, *WORDS)
    prose = pick("prose", "", "see ", "and then the ", "Lorem ipsum. ", "was ", "of the ")
    sep = pick("sep", " = ", "=", ": ", ":", " := ")
    quote = pick("quote", '"', "'", "")
    secret = pick("name", "token", "secret", "password", "api_key", "apikey", "auth_token", "access_key", "client_secret", "TOKEN", "API_KEY", "Authorization: Bearer")
    plain = pick("plain", "sha256", "md5", "commit", "checksum", "digest", "uuid", "etag", "revision", "id", "order", "ref")
    kinds = [
        (1, hexed.substr(F.lit(1), length("a", 32, 40)), F.concat(prose, secret, sep, quote), quote),
        (1, mixed.substr(F.lit(1), length("b", 20, 40)), F.concat(prose, secret, sep, quote), quote),
        (1, F.concat(F.lit("AKIA"), F.upper(mixed.substr(1, 16)), F.lit("7")), F.concat(prose, pick("aws", "key ", "aws_access_key_id = ", "")), F.lit(" ")),
        (1, F.concat(pick("p", "ghp_", "sk-live-", "xoxb-", "glpat-"), mixed.substr(F.lit(1), length("c", 24, 36)), F.lit("4")), F.concat(prose, quote), quote),
        (0, hexed.substr(F.lit(1), length("f", 32, 40)), F.concat(prose, plain, pick("s2", " ", ": ", " = ", "=")), F.lit(" ")),
        (0, digits.substr(F.lit(1), length("g", 16, 19)), F.concat(prose, pick("num", "card ", "", "phone ", "no. ", "and ")), F.lit(" and")),
        (0, F.concat(word("w1"), F.lit("_"), word("w2"), F.lit("_"), word("w3"), F.lit("_"), (i % 90 + 10).cast("string")), F.concat(prose, pick("l7", "", "def ", "self.", "= ")), F.lit("(")),
        (0, F.concat(F.lit("2024/"), word("w4"), F.lit("-"), word("w5"), F.lit("-"), word("w6")), F.concat(prose, F.lit("https://example.com/")), pick("r8", ".html", "/", " ")),
        (0, F.concat_ws("-", hexed.substr(1, 8), hexed.substr(9, 4), hexed.substr(13, 4), hexed.substr(17, 4), hexed.substr(21, 12)), F.concat(prose, pick("l9", "uuid ", "id: ", "", "guid=")), F.lit(" ")),
        (0, F.concat(word("w7"), F.lit("-"), hexed.substr(1, 20)), F.concat(prose, F.lit("/assets/")), pick("r10", ".js", ".css", ".png")),
        (0, hexed.substr(F.lit(1), length("k", 24, 40)), prose, F.lit(" ")),
        (0, F.concat(word("w8"), word("w9"), word("w10"), (i % 9).cast("string"), F.lit("and"), word("w11")), F.concat(prose, secret, pick("s12", " for ", " of ", " named ")), F.lit(" ")),
    ]
    letters, low = F.regexp_replace(mixed, "[0-9]", ""), F.translate(salt("z"), "0123456789", "ghijkmnprs")
    env = F.concat_ws("_", F.upper(word("e1")), F.upper(word("e2")), pick("e3", "KEY", "TOKEN", "SECRET", "PASSWORD", "NAME", "PATH"))
    stem = lambda s: F.translate(salt(s).substr(1, 5), "0123456789", "eaionrstlu")
    joined = lambda by, first, *rest: F.concat(word(first), *[x for s in rest for x in (pick(by, "_", "-", "/"), word(s))])
    key = pick("env", "AWS_SECRET_ACCESS_KEY", "API_KEY", "DB_PASSWORD", "CLIENT_SECRET", "AUTH_TOKEN")
    kinds += [
        (1, F.base64(F.unhex(salt("q"))).substr(F.lit(1), length("q1", 24, 43)), F.concat(prose, pick("q2", "export ", "", "- "), key, pick("q3", "=", "=", ": ", " = "), quote), quote),
        (1, mixed.substr(F.lit(1), length("u", 16, 40)), F.concat(pick("u1", "https://example.com/", "https://api.example.com/", "/"), word("u2"), pick("u3", "?", "?id=7&"), secret, F.lit("=")), pick("u4", "", "&page=2", " ", "#top")),
        (1, low.substr(F.lit(1), length("u5", 16, 24)), F.concat(prose, secret, sep, quote), quote),
        (1, letters.substr(F.lit(1), length("u6", 16, 28)), F.concat(prose, secret, sep, quote), quote),
        (0, env, F.concat(prose, pick("e4", "export ", "", "set ")), F.concat(pick("e5", "=", " = ", ": ", " "), quote, mixed.substr(1, 9))),
        (0, joined("v0", "v1", "v2", "v3"), F.concat(prose, secret, sep, quote), quote),
        (0, joined("v4", "v5", "v6", "v7", "v8"), F.concat(prose, word("v9"), pick("vs", "=", " = ", "/", " ", "('")), pick("vr", "", " ", ".", "(", "')")),
        (0, F.concat(*map(stem, "abcd")), F.concat(prose, pick("w", "", "the ", "die ", "(")), pick("w0", " ", ".", ",", ")")),
        (0, F.repeat(pick("y", "-", "_", "/", "+", "+-", "x"), length("y1", 16, 60)), F.concat(prose, pick("y2", "", "| ", "= ", "token ")), pick("y3", "", "|", " ")),
    ]
    n = F.lit(len(kinds))
    choose = lambda k: F.element_at(F.array(*[x[k] if isinstance(x[k], Column) else F.lit(x[k]) for x in kinds]), (i % n + 1).cast("int"))
    shout = F.pmod(F.xxhash64(F.lit("up"), i), F.lit(8)) == 0
    up = lambda c: F.when(shout, F.upper(c)).otherwise(c)
    return spark.range(0, rows, 1, 1).select(up(choose(1)).alias("candidate"), up(choose(2)).alias("left"), up(choose(3)).alias("right"), choose(0).cast("double").alias("label"))


def forest_sql(findings: DataFrame, prefix: str = "", trees: int = TREES, depth: int = DEPTH) -> str:
    """A trained random forest as one SQL expression over the feature names: the share of secrets."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.feature import VectorAssembler

    cols = feature_columns(F.col("candidate"), F.col("left"), F.col("right"))
    data = findings.select("label", *[c.alias(k) for k, c in cols.items()])
    model = RandomForestClassifier(featuresCol="x", labelCol="label", numTrees=trees, maxDepth=depth, seed=17).fit(VectorAssembler(inputCols=list(cols), outputCol="x").transform(data))

    def walk(node) -> str:
        if node.getClass().getSimpleName() == "LeafNode":
            stats = list(node.impurityStats().stats())
            return f"{stats[1] / max(sum(stats), 1e-9):.6f}D"
        split = node.split()
        return f"CASE WHEN {prefix}{FEATURES[split.featureIndex()]} <= {split.threshold():.9f}D THEN {walk(node.leftChild())} ELSE {walk(node.rightChild())} END"

    return "(" + " + ".join(walk(t._call_java("rootNode")) for t in model.trees) + f") / {float(trees)}D"


def findings_of(text: Column, forest: str) -> Column:
    """An array of (number, candidate, score) of all candidates of a text."""
    pieces, found = F.split(text, CANDIDATE, -1), F.regexp_extract_all(text, F.lit(CANDIDATE), F.lit(0))
    # the surroundings reach over the neighbouring candidates: a long name before '=' is one itself
    part = lambda a, i: F.coalesce(F.get(a, i), F.lit(""))
    left = lambda i: F.right(F.concat(part(found, i - 2), part(pieces, i - 1), part(found, i - 1), F.get(pieces, i)), F.lit(LEFT))
    right = lambda i: F.left(F.concat(F.get(pieces, i + 1), part(found, i + 1)), F.lit(RIGHT))
    around = F.transform(found, lambda c, i: F.struct(i.alias("number"), c.alias("candidate"), left(i).alias("left"), right(i).alias("right")))
    described = F.transform(around, lambda x: F.struct(x["number"].alias("number"), x["candidate"].alias("candidate"), F.struct(*[c.alias(k) for k, c in feature_columns(x["candidate"], x["left"], x["right"]).items()]).alias("f")))
    return F.transform(described, lambda x: F.struct(x["number"].alias("number"), x["candidate"].alias("candidate"), _scored(x, forest).alias("score")))


def _scored(x: Column, forest) -> Column:
    return forest(x["f"])


def compiled(forest: str):
    """The forest's expression over a struct of features, as a function of that struct's column."""
    import re

    class Tree:
        def __init__(self, text):
            self.tokens, self.at = re.findall(r"CASE WHEN|<=|THEN|ELSE|END|[A-Za-z_]+|-?[0-9.]+(?:E-?[0-9]+)?D", text), 0

        def parse(self):
            t = self.tokens[self.at]
            if t != "CASE WHEN":
                self.at += 1
                return float(t[:-1])
            name, cut = self.tokens[self.at + 1], float(self.tokens[self.at + 3][:-1])
            self.at += 5
            left = self.parse()
            self.at += 1
            right = self.parse()
            self.at += 1
            return name, cut, left, right

    body = forest[1 : forest.rindex(")")]
    trees = [Tree(t).parse() for t in body.split(" + ")]

    def column(node, f: Column) -> Column:
        if isinstance(node, float):
            return F.lit(node)
        name, cut, a, b = node
        return F.when(f[name] <= cut, column(a, f)).otherwise(column(b, f))

    def total(f: Column) -> Column:
        out = column(trees[0], f)
        for t in trees[1:]:
            out = out + column(t, f)
        return out / len(trees)

    return total


def scan(docs: DataFrame, forest, cut: float = CUT) -> DataFrame:
    """A row for each finding held to be a secret: doc_id, start and length in characters, its digest, score."""
    docs = C.docs_of(docs).filter(F.col("text").rlike(CANDIDATE))
    hit = docs.select("doc_id", F.split("text", CANDIDATE, -1).alias("pieces"), F.regexp_extract_all("text", F.lit(CANDIDATE), F.lit(0)).alias("all"), F.filter(findings_of(F.col("text"), forest), lambda x: x["score"] >= cut).alias("found")).filter(F.size("found") > 0)
    each = hit.select("doc_id", "pieces", "all", F.explode("found").alias("x"))
    add = lambda s, y: s + F.length(y).cast("long")
    zero, number = F.lit(0).cast("long"), F.col("x.number")
    start = F.aggregate(F.slice("pieces", F.lit(1), number + 1), zero, add) + F.aggregate(F.slice("all", F.lit(1), number), zero, add)
    return each.select("doc_id", start.alias("start"), F.length("x.candidate").cast("long").alias("length"), F.sha2("x.candidate", 256).alias("secret_sha256"), F.round("x.score", 6).alias("score"))


def redact(docs: DataFrame, forest, cut: float = CUT) -> DataFrame:
    """The documents with each secret replaced, all columns kept."""
    text = F.col("text")
    pieces, found = F.split(text, CANDIDATE, -1), findings_of(text, forest)
    shown = F.transform(found, lambda x: F.when(x["score"] >= cut, F.lit(REDACTED)).otherwise(x["candidate"]))
    joined = F.array_join(F.flatten(F.zip_with(pieces, shown, lambda p, s: F.array(p, F.coalesce(s, F.lit(""))))), "")
    return docs.withColumn("text", F.when(text.rlike(CANDIDATE), joined).otherwise(text))


def trained(spark: SparkSession):
    return compiled(forest_sql(labelled_findings(spark)))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(C.table(spark, sf_dir, "documents"), trained(spark))
