"""Secret scans: pattern candidates, then a random forest that removes false positives. DataFrame functions only.

One regular expression finds candidates; splitting a text by it gives what stands before and after each. The forest
sees length, character classes and transitions, dictionary coverage, path words and neighbouring words. It is grown on
labelled findings: texts with one finding each and whether it is a secret, a user's own or the stated ones, which are
made by kind (credentials in several notations; digests, numbers, placeholders, identifiers that only look so). It is
compiled to an expression over the array of a row's candidates, so a scan is one narrow pass over the texts: no explode,
no join, no shuffle, and texts can be redacted in place.
"""

from __future__ import annotations

from functools import reduce

from pyspark.ml.classification import RandomForestClassifier
from pyspark.ml.feature import VectorAssembler
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from perturblearn.llm.common import materialize, text_of

#: Labelled findings that a forest is grown on at most, drawn by hash, and stated ones of each kind.
TRAIN_FINDINGS = 20_000
EACH_KIND = 160
TREES, DEPTH, SEED = 16, 6, 17
THRESHOLD = 0.5
#: Characters of context on either side.
AROUND = 48
#: Candidates of a text that are summed up together.
BLOCK = 256

# Public formats of credentials.
FORMATS = {
    "private_key": r"-----BEGIN [A-Z ]{0,24}PRIVATE KEY-----(?:(?s:.{0,100000}?)-----END [A-Z ]{0,24}PRIVATE KEY-----)?",
    "cloud_key_id": r"(?:AKIA|ASIA)[0-9A-Z]{16}",
    "hosting_token": r"gh[pousr]_[A-Za-z0-9]{36,}",
    "chat_token": r"xox[abprs]-[A-Za-z0-9-]{10,}",
    "maps_key": r"AIza[0-9A-Za-z_-]{35}",
    "web_token": r"eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}",
    "url_login": r"(?<=://)[^\s:/@]{1,64}:[^\s/@]{3,128}(?=@)",
}
NAMES = r"(?:password|passwd|passphrase|pwd|secret|token|api[_-]?key|access[_-]?key|auth[_-]?key|private[_-]?key|credentials?)"
#: A credential's name, whatever stands before or after it in the same word, a closing quote, and what assigns: this is
#: what stands before a value, and is given back to the text around it.
ASSIGNS = rf"(?i:{NAMES})[\w-]{{0,24}}[\"']?\s{{0,3}}(?:=>|:=|[:=])\s{{0,3}}[\"']?"
VALUE = r"[^\s\"'`,;<>()\[\]]{8,}+"
OPAQUE = r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]{0,64}[0-9])[A-Za-z0-9+/_-]{16,}+={0,2}"
CANDIDATE = "|".join([*FORMATS.values(), ASSIGNS + VALUE, OPAQUE])

# Frequent words and word parts of the languages scanned, for dictionary coverage.
DICTIONARY = (
    "the and tion ing that with for are ment ent que der die und ein sch lich keit heit ung les des eau ait cion mente ado para los las con est ver pro ter ation able ous ive ness user name test data file "
    "page home mail com www http from this have not you was his her they which there would about time people year work day world life hand part place case week company system program question government "
    "number night point group problem fact value string config client server service request response index table column return class function public static version update create delete insert select "
    "index image style color width height border button label input output default example local remote branch commit merge release master nicht auch sich nach haben werden dans pour avec sont plus "
    "comme cette como pero esta entre cuando sobre also mit von auf sur une por del"
).split()
DICTIONARY_PATTERN = f"({'|'.join(sorted(DICTIONARY, key=lambda w: (-len(w), w)))})"
TEST_PATH = r"(?i)(\b|[_/-])(tests?|examples?|samples?|mocks?|fixtures?|specs?|docs?|demos?)(\b|[_/-])"
MOCK = r"(?i)(\b(example(?!\.(?:com|org|net)\b)|test|dummy|placeholder|sample|your|changeme|redacted|fake)(\b|_|-)|xxxx)"
DIGEST = r"(?i)(sha-?\d*|md5|commit|checksum|digest|revision|etag|uuid|isbn|phone|tel|call)\W{0,4}$"
FEATURES = ["length", "digits", "upper", "classes", "turns", "distinct", "hex", "numeric", "covered", "vowels", "path", "named", "assigned", "quoted", "mock", "digest", "format"]


def _count(text: Column, pattern: str) -> Column:
    return F.regexp_count(text, F.lit(pattern)).cast("double")


def _flag(condition: Column) -> Column:
    return F.coalesce(condition, F.lit(False)).cast("double")


def features(candidate: Column, before: Column, after: Column, path: Column) -> list[Column]:
    """In the order of FEATURES."""
    n = F.greatest(F.length(candidate), F.lit(1)).cast("double")
    lower = F.lower(candidate)
    near = F.concat(before, F.lit(" "), candidate, F.lit(" "), after)
    return [
        F.least(F.length(candidate), F.lit(500)).cast("double"),
        _count(candidate, "[0-9]") / n,
        _count(candidate, "[A-Z]") / n,
        F.size(F.array_distinct(F.split(F.regexp_replace(F.regexp_replace(F.regexp_replace(candidate, "[a-z]", "a"), "[A-Z]", "A"), "[0-9]", "0"), ""))).cast("double"),
        (_count(candidate, "[a-z]+|[A-Z]+|[0-9]+|[^A-Za-z0-9]+") - 1) / n,
        F.size(F.array_distinct(F.split(F.substring(candidate, 1, 400), ""))) / F.least(n, F.lit(64.0)),
        _flag(candidate.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")),
        _flag(candidate.rlike("^[0-9+/_=.()-]+$")),
        (n - F.length(F.regexp_replace(lower, DICTIONARY_PATTERN, ""))) / n,
        _count(lower, "[aeiou][^aeiou0-9]") / n,
        _flag(path.rlike(TEST_PATH)),
        _flag(before.rlike(rf"(?i){NAMES}[^\n]{{0,32}}$")),
        _flag(before.rlike(r"[:=]>?\s*[\"']?$")),
        _flag(before.rlike(r"[\"']$") & after.rlike(r"^[\"']")),
        _flag(near.rlike(MOCK)),
        _flag(before.rlike(DIGEST)),
        _flag(candidate.rlike(f"^(?:{'|'.join(FORMATS.values())})$")),
    ]


def kind_of(candidate: Column, before: Column) -> Column:
    kind = F.when(before.rlike(rf"{ASSIGNS}$"), "assigned").otherwise("opaque")
    for name, pattern in reversed(FORMATS.items()):
        kind = F.when(candidate.rlike(f"^(?:{pattern})$"), name).otherwise(kind)
    return kind


def with_candidates(docs: DataFrame, text: str, path: str | None) -> DataFrame:
    """`docs` with __gaps (the text around candidates) and __found: candidate, start, before, after, f (features) of each."""
    whole = text_of(F.col(f"`{text}`"))
    place = F.coalesce(F.col(f"`{path}`").cast("string"), F.lit("")) if path else F.lit("")
    out = docs.withColumn("__raw", F.regexp_extract_all(whole, F.lit(CANDIDATE), F.lit(0)))
    out = out.withColumn("__gaps", F.when(F.size("__raw") > 0, F.split(whole, CANDIDATE, -1)).otherwise(F.array(whole)))
    at = lambda c, i: F.get(c, i)
    # Names and assignments go back to what stands before the value.
    out = out.withColumn("__names", F.transform("__raw", lambda h: F.regexp_extract(h, f"^{ASSIGNS}(?={VALUE}$)", 0)))
    out = out.withColumn("__hits", F.transform("__raw", lambda h, i: F.substring(h, F.length(at(F.col("__names"), i)) + 1, F.length(h))))
    out = out.withColumn("__gaps", F.transform("__gaps", lambda g, i: F.concat(g, F.coalesce(at(F.col("__names"), i), F.lit("")))))
    # Where each candidate starts: lengths of all gaps and candidates before it, by blocks so that no sum is long.
    out = out.withColumn("__sizes", F.transform("__hits", lambda h, i: F.length(at(F.col("__gaps"), i)).cast("long") + F.length(h)))
    total = lambda a: F.aggregate(a, F.lit(0).cast("long"), lambda acc, x: acc + x)
    sums = F.transform(F.sequence(F.lit(0), F.floor(F.size("__sizes") / BLOCK).cast("int")), lambda b: total(F.slice("__sizes", b * BLOCK + 1, F.lit(BLOCK))))
    out = out.withColumn("__blocks", F.when(F.size("__hits") > 0, sums))
    out = out.withColumn("__upto", F.aggregate("__blocks", F.array(F.lit(0).cast("long")), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1) + x))))
    start = lambda i: at(F.col("__upto"), F.floor(i / BLOCK).cast("int")) + total(F.slice("__sizes", F.floor(i / BLOCK).cast("int") * BLOCK + 1, i % BLOCK)) + F.length(at(F.col("__gaps"), i))
    found = F.transform("__hits", lambda h, i: F.struct(h.alias("candidate"), start(i).cast("long").alias("start"), F.right(at(F.col("__gaps"), i), F.lit(AROUND)).alias("before"), F.left(at(F.col("__gaps"), i + 1), F.lit(AROUND)).alias("after")))
    found = F.transform(found, lambda c: F.struct(c["candidate"], c["start"], c["before"], c["after"], F.array(*features(c["candidate"], c["before"], c["after"], place)).alias("f")))
    return out.withColumn("__found", found)


#: Kinds of stated findings: whether it is a secret, the path and the text, as SQL over h (64 hexadecimal digits of a hash),
#: b (its bytes in base 64 without marks) and n (a number).
STATED = {
    "quoted": (1, "concat('src/app', n % 9, '.py')", "concat('then token = \"', substr(h, 1, 40), '\" was set')"),
    "hexadecimal": (1, "concat('src', n % 19)", "concat('words ', element_at(array('token', 'secret', 'api_key', 'auth-key'), 1 + n % 4), element_at(array('=', ': ', ' = \\'', ': \"'), 1 + n % 4), substr(h, 1, 32 + 8 * (n % 3)), element_at(array(' and', ' then', '\\' on', '\" so'), 1 + n % 4))"),
    "session": (1, "'web/server.conf'", "concat('session_secret = \"', h, '\"')"),
    "hidden": (1, "concat('src', n % 19)", "concat('some words api_key: \"', substr(b, 1, 32), '\" more words')"),
    "environment": (1, "'deploy/prod.env'", "concat('DB_PASSWORD=', substr(b, 1, 8), '&', substr(h, 1, 4), '\nPORT=5432')"),
    "json": (1, "'config/app.json'", "concat('{\"password\": \"', substr(b, 1, 6), '!', substr(b, 9, 5), '\", \"port\": 80}')"),
    "unquoted": (1, "'notes/setup.txt'", "concat('login with password: ', substr(b, 1, 7), substr(h, 1, 6), ' today')"),
    "passphrase": (1, "'ops/run.sh'", "concat('export SECRET_KEY=\\'', substr(b, 1, 40), '\\'')"),
    "cloud": (1, "'infra/main.tf'", "concat('access_key = AKIA', upper(substr(h, 1, 16)), ' region')"),
    "hosting": (1, "'ci/build.yml'", "concat('GITHUB_TOKEN=ghp_', substr(b, 1, 36))"),
    "chat": (1, "'bot.js'", "concat('send xoxb-', n, '-', substr(b, 1, 24), ' to it')"),
    "web": (1, "'api.http'", "concat('Authorization: Bearer eyJ', substr(b, 1, 18), '.eyJ', substr(b, 20, 18), '.', substr(h, 1, 30))"),
    "login": (1, "'db.cfg'", "concat('connect postgres://admin:', substr(b, 1, 12), '@db.internal/main')"),
    "key": (1, "'id_rsa'", "concat('-----BEGIN RSA PRIVATE KEY-----\nProc-Type: 4,ENCRYPTED\n', b, '\n-----END RSA PRIVATE KEY-----')"),
    "bare": (1, "concat('src', n % 19)", "concat('the secret is ', substr(b, 1, 36), ' and so on')"),
    "commit": (0, "'CHANGELOG.md'", "concat('commit ', substr(h, 1, 40), ' by someone')"),
    "checksum": (0, "'dist/sums.txt'", "concat('md5: ', substr(h, 1, 32), '  package.tar')"),
    "digest": (0, "'image.yml'", "concat('image@sha256:', h)"),
    "uuid": (0, "concat('src', n % 19)", "concat('uuid ', substr(h, 1, 8), '-', substr(h, 9, 4), '-', substr(h, 13, 4), '-', substr(h, 17, 4), '-', substr(h, 21, 12))"),
    "number": (0, "concat('src', n % 19)", "concat('call ', lpad(conv(substr(h, 1, 13), 16, 10), 16, '4'), ' now')"),
    "placeholder": (0, "'README.md'", "concat('password = \"', element_at(array('changeme-', 'your-password-', 'xxxxxxxx', 'placeholder', 'example-value'), 1 + n % 5), substr(h, 1, 2), '\" here')"),
    "example": (0, "concat('src', n % 19)", "concat('example token = \"', substr(h, 1, 40), '\" dummy')"),
    "fixture": (0, "'tests/fixtures/keys.py'", "concat('token = \"', substr(h, 1, 40), '\" for a mock')"),
    "reference": (0, "'settings.yml'", "concat('password: ', element_at(array('${DB_PASSWORD}', 'os.environ', 'get_password_from_file', 'settings.password', 'process.env.SECRET'), 1 + n % 5), ' end')"),
    "prose": (0, "'post.txt'", "concat('the token: ', element_at(array('something', 'whatever', 'authentication', 'necessary', 'information'), 1 + n % 5), ' that people return')"),
    "identifier": (0, "'code.java'", "concat('call getUserNameFromTable', n % 99, 'WithIndex and test_data_file_name_', n % 50)"),
    "word": (0, "'text.txt'", "concat('about the', element_at(array('mentingationable', 'tionablenessing', 'heitlichkeitung', 'mentecionpara'), 1 + n % 4), n, 'ationmentthe word')"),
    "path": (0, "'log.txt'", "concat('open /home/user/data/file', n % 999, '/version2/page_name done')"),
    "picture": (0, "'style.css'", "concat('url(data:image/png;base64,', b, b, ') border')"),
}


def stated(spark: SparkSession, each: int = EACH_KIND) -> DataFrame:
    """kind, label, path, text: labelled findings by kind, the same ones at any time."""
    kinds = list(STATED)
    told = lambda values: f"element_at(array({', '.join(values)}), i + 1)"
    rows = spark.range(each * len(kinds)).selectExpr(f"CAST(id % {len(kinds)} AS INT) AS i", f"sha2(concat('finding ', id div {len(kinds)}), 256) AS h0")
    named = rows.selectExpr("i", "h0", told([f"'{k}'" for k in kinds]) + " AS kind")
    seeded = named.selectExpr("i", "kind", "sha2(concat(h0, kind), 256) AS h", "CAST(pmod(hash(h0, i), 100000) AS INT) AS n").withColumn("b", F.regexp_replace(F.base64(F.unhex("h")), "[+/=]", "z"))
    labels, paths, texts = ([str(v[at]) for v in STATED.values()] for at in range(3))
    return seeded.selectExpr("kind", f"CAST({told(labels)} AS DOUBLE) AS label", f"{told(paths)} AS path", f"{told(texts)} AS text")


def findings(labelled: DataFrame, text: str = "text", path: str | None = "path", label: str = "label", most: int = TRAIN_FINDINGS) -> DataFrame:
    """Columns of FEATURES and label of the candidates in labelled texts (label: 1 if what they hold are secrets), `most`
    at most, by hash. Texts without candidate or label give none."""
    told = labelled.where(F.col(label).isNotNull()).select(F.col(label).cast("double").alias("__label"), F.col(text).alias("__text"), *([F.col(path).alias("__path")] if path else []))
    told = materialize(told, "labelled")  # texts may be made by expressions, which are not to be copied to each use
    one = with_candidates(told, "__text", "__path" if path else None).select("__label", "__text", F.explode("__found").alias("c"))
    order = F.xxhash64("__text", F.lit(SEED))
    flat = one.select(order.alias("__order"), F.col("c.start").alias("__start"), *[F.col("c.f")[i].alias(name) for i, name in enumerate(FEATURES)], F.col("__label").alias("label"))
    return flat.orderBy("__order", "__start", "label").limit(most).select(*FEATURES, "label")


def grow(findings: DataFrame) -> list | float:
    """Trees as nested tuples (feature, threshold, left, right) over shares of positives; a number if one label is all there is."""
    findings = materialize(findings, "findings")
    seen = {r[0]: r[1] for r in findings.groupBy("label").count().collect()}
    if len(seen) < 2:
        return float(next(iter(seen), 0.0))
    data = VectorAssembler(inputCols=FEATURES, outputCol="x").transform(findings)
    forest = RandomForestClassifier(featuresCol="x", labelCol="label", numTrees=TREES, maxDepth=DEPTH, seed=SEED, maxBins=64, featureSubsetStrategy="0.5").fit(data)

    def read(node):
        if node.numDescendants() == 0:
            stats = list(node.impurityStats().stats())
            return stats[1] / max(sum(stats), 1e-12)
        split = node.split()
        return (split.featureIndex(), split.threshold(), read(node.leftChild()), read(node.rightChild()))

    return [read(tree._call_java("rootNode")) for tree in forest.trees]


def forest_score(forest: list | float, f: Column) -> Column:
    """Mean share of positives over the trees, as an expression over an array of features."""
    if isinstance(forest, float):
        return F.lit(forest)

    def tree(node) -> Column:
        if isinstance(node, float):
            return F.lit(node)
        feature, threshold, left, right = node
        return F.when(F.get(f, F.lit(feature)) <= F.lit(threshold), tree(left)).otherwise(tree(right))

    return reduce(lambda a, b: a + b, [tree(t) for t in forest]) / F.lit(float(len(forest)))


def scan(docs: DataFrame, forest: list | float | None = None, text: str = "text", path: str | None = "source", redact: bool = False, threshold: float = THRESHOLD) -> DataFrame:
    """All rows and columns of `docs` with secrets (candidate, start, kind, score), n_candidates and, if asked, redacted.

    Starts are counted in code points from 0. Without `forest`, one is grown from the stated labelled findings; give
    `grow(findings(...))` for your own. `redacted` has `[SECRET]` for each secret. Null and empty texts have no candidates (redacted: as they
    were); texts of any length are read whole; a null path is empty; equal rows get equal results; a forest from findings of one
    label alone scores all with that label, from none with 0. Clashing columns are replaced.
    """
    path = path if path in docs.columns else None
    if forest is None:
        forest = grow(findings(stated(docs.sparkSession)))
    kept = docs.drop("secrets", "n_candidates", "redacted")
    out = with_candidates(kept, text, path)
    scored = F.transform("__found", lambda c: F.struct(c["candidate"].alias("candidate"), c["start"].alias("start"), kind_of(c["candidate"], c["before"]).alias("kind"), forest_score(forest, c["f"]).alias("score")))
    out = out.withColumn("__scored", scored)
    result = [F.filter("__scored", lambda c: c["score"] >= threshold).alias("secrets"), F.size("__hits").cast("long").alias("n_candidates")]
    if redact:
        pieces = F.transform("__gaps", lambda g, i: F.concat(g, F.when(F.get(F.col("__scored"), i)["score"] >= threshold, F.lit("[SECRET]")).otherwise(F.coalesce(F.get(F.col("__hits"), i), F.lit("")))))
        result.append(F.when(F.size("__hits") > 0, F.array_join(pieces, "")).otherwise(F.col(f"`{text}`")).alias("redacted"))
    return out.select(*[F.col(f"`{c}`") for c in kept.columns], *result)
