"""Secret scans in DataFrame functions alone: a pattern finds candidates, a random forest removes the false ones.

A candidate is a run of 16 key characters or more, or a run of 6 other characters than blanks and quotes or more that is
assigned to a telling name, or a password inside a URL. Its features: length, changes of character class,
shares of digits, capitals and hexadecimal digits, the log-likelihood ratio of its character transitions, dictionary coverage, path marks,
different characters, telling and harmless words before it, an assignment before it, a quote behind it.

The transition model is of first order over character classes and counted from the labelled findings. The forest grows level by
level from counts of (tree, node, feature, bin, label): each level's splits are joined to the findings, which
are only ever aggregated; the driver sees the counts, whose number is fixed by TREES, DEPTH and BINS. It becomes arrays of nodes that a higher-order function walks.

Labelled findings are a table (candidate, before, after, label). Rows whose hash is divisible by HELD_OUT teach nothing; report() gives precision
and recall on them. Without a table of the user's, training_findings() takes two sources. made_findings() writes MADE rows by rule: keys,
tokens and passwords as such things are written, and paths, identifiers, digests, numbers, fillers and placeholders. plain_findings() takes up to
PLAIN false findings from the documents: candidates of letters or digits alone, which no telling name precedes, one for each value of a hash.

Defined cases: null and empty texts have no findings; findings are numbered from 0 in each text; equal rows have equal findings
each; null doc_ids stay; other columns are ignored (redacted() keeps them)."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

RUN = r"(?<![A-Za-z0-9+/_-])[A-Za-z0-9+/_-]{16,}+={0,2}"
ASSIGNED = r"""(?<=[=:] ?["']?)(?<=(?i:passw(?:or)?d|pwd|secret|token|api[_-]?key|auth|credential|access[_-]?key)["']? {0,2}[=:] ?["']?)[^\s"'`<>(){}\[\],;=]{6,}+"""
IN_URL = r"(?<=:)(?<=://[A-Za-z0-9._-]{1,32}:)[^\s/@:]{6,}+(?=@)"
CANDIDATE = f"{ASSIGNED}|{IN_URL}|{RUN}"
BEFORE, AFTER = 48, 16
MADE, PLAIN, HELD_OUT = 2400, 1200, 4
TREES, DEPTH, BINS, TRIED = 9, 5, 8, 5
THRESHOLD = 0.5
MASK = "<SECRET>"

# Words that identifiers and prose are made of, in English, German, French and Spanish.
DICTIONARY = (
    "about access account action address after again agent all also and any app application archive are array available back base been before bin block body both build but button bytes cache call can case change char check "
    "class clean client close code column commit common component config connect content context control copy core count create current data date day default delete design detail device document does down each edit element "
    "empty end entry error event every example export factory field file find first for format from function general get global group handler hash have header help hidden home host html http icon image import index info "
    "input insert int internal item java job key label last lib library like line link list load local location log long loop main make manager map match max member menu message meta method min mode model module more most "
    "name network new next node not note null number object off old one only open option order other out over package page panel parameter parent part path place plugin point position post print process product project "
    "property public query queue range read record region remove report request reset resource response result return root row rule run sample save schema script search section select send server service session set share "
    "show simple site size sort source space start state static station status step stop store stream string style sub sum system table target task template test text than that the their them then there they this thread time "
    "title total tree type under unit update upload url use user util value var version view was web were what when where which while width will window with word work write year you your "
    "aber alle auch auf aus bei dann das dem den der des die doch durch ein eine einen einer für haben hat ich ist kann mehr mit nach nicht noch nur oder schon sein sich sind sie über und unter viel vom von vor war was wenn wer wie wir wird zum zur "
    "aussi avec bien cette comme dans deux elle est être faire fait les leur mais même nous ont par pas peut plus pour que qui sans ses son sont sur tous tout très une vous "
    "años como con cuando del desde donde dos ella entre era ese está esta este hay las los más muy nos otro para pero por porque puede ser sin sobre son sus también tiene todo una vez"
).split()
# A letter for each character class of the transition model.
CLASSES = {"e": "ae", "v": "iouy", "h": "bcdf", "c": "ghjklmnpqrstvwxz", "U": "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0": "0123456789", "-": "_-+="}

_HOT = r"(?i)(secret|token|passw|pwd|api.?key|auth|credential|private|access.?key|bearer)"
_COLD = r"(?i)(sha-?\d|md5|checksum|digest|commit|uuid|guid|hash|revision|example|integrity|etag|build)"
FEATURES = ["length", "changes", "digits", "capitals", "hexadecimal", "transitions", "dictionary", "path", "different", "hot", "cold", "assigned", "quoted"]


def _pairs(c: Column) -> Column:
    """The class pairs of c's neighbouring characters; any other character is of class /."""
    classes = F.regexp_replace(c, "[^A-Za-z0-9_+=-]", "/")
    classes = F.translate(classes, "".join(CLASSES.values()), "".join(k * len(v) for k, v in CLASSES.items()))
    n = F.length(c)
    return F.when(n > 1, F.transform(F.sequence(F.lit(1), n - 1), lambda i: F.substring(classes, i, F.lit(2)))).otherwise(F.array().cast("array<string>"))


def transitions(labelled: DataFrame) -> dict[str, float]:
    """Of each class pair the log of how much likelier it follows its first class in secrets than in others."""
    counts = labelled.select("label", F.explode(_pairs(F.col("candidate"))).alias("pair")).groupBy("pair", "label").count().collect()  # 128 rows at most
    marks = [*CLASSES, "/"]
    n = {(a + b, y): 1.0 for a in marks for b in marks for y in (0, 1)}
    for r in counts:
        n[r.pair, r.label] += r["count"]
    total = {(a, y): sum(n[a + b, y] for b in marks) for a in marks for y in (0, 1)}
    return {a + b: round(math.log(n[a + b, 1] / total[a, 1]) - math.log(n[a + b, 0] / total[a, 0]), 6) for a in marks for b in marks}


def _covered(c: Column, words: list[str]) -> Column:
    """Share of c that these words cover, the longest first."""
    pattern = "(?i)(" + "|".join(sorted(words, key=lambda w: (-len(w), w))) + ")"
    return 1 - F.length(F.regexp_replace(c, pattern, "")) / F.length(c)


def _share(c: Column, chars: str) -> Column:
    return F.length(F.regexp_replace(c, f"[^{chars}]", "")) / F.length(c)


def features(c: Column, before: Column, after: Column, ratios: dict[str, float]) -> Column:
    """A struct of FEATURES, all double."""
    table = F.create_map(*(F.lit(x) for pair in sorted(ratios.items()) for x in pair))
    flag = lambda x: x.cast("double")
    made = [
        F.length(c).cast("double"),
        (F.length(F.regexp_replace(c, "[a-z]+|[A-Z]+|[0-9]+|[^a-zA-Z0-9]+", "#")) - 1) / F.length(c),
        _share(c, "0-9"),
        _share(c, "A-Z"),
        _share(c, "0-9a-f"),
        F.aggregate(_pairs(c), F.lit(0.0), lambda total, p: total + table[p]) / F.length(c),
        _covered(c, DICTIONARY),
        F.length(F.regexp_replace(c, "[^/]", "")).cast("double") + flag(before.rlike(r"(://\S*|[./\\])$")),
        F.size(F.array_distinct(F.split(c, ""))) / F.length(c),
        flag(before.rlike(_HOT)),
        flag(before.rlike(_COLD)),
        flag(before.rlike(r"[=:]\s*[\"']?$")),
        flag(after.rlike("^[\"']")),
    ]
    return F.struct(*(x.alias(n) for x, n in zip(made, FEATURES, strict=True)))


def made_findings(spark: SparkSession, n: int = MADE) -> DataFrame:
    """n labelled findings by rule, the same each time: half of them secrets."""
    draw = lambda k, m: F.pmod(F.xxhash64("id", F.lit(k)), F.lit(m)).cast("int")
    pick = lambda k, words: F.element_at(F.array(*map(F.lit, words)), draw(k, len(words)) + 1).alias(k)
    hashed = lambda k: F.concat_ws(":", F.col("id").cast("string"), F.lit(k)).cast("binary")
    long_words = [w for w in DICTIONARY if len(w) > 3]
    drawn = spark.range(n).select(
        "id", *(pick(f"w{k}", long_words) for k in range(5)), F.sha2(hashed("h"), 256).alias("hex"), F.regexp_replace(F.base64(F.unhex(F.sha2(hashed("m"), 512))), "[+/=]", "").alias("mixed"),
        pick("name", ["token", "api_key", "secret", "password", "auth_token", "client_secret", "PRIVATE_KEY", "access-key", "pwd"]), pick("is", [" = \"", "=", ": ", ": \"", " = '"]),
        pick("harmless", ["commit ", "sha256: ", "md5 checksum ", "uuid=", "hash: ", "revision ", "build ", "etag: \"", "integrity="]), pick("quote", ["\"", "'", " ", "\n"]), pick("sep", ["_", "-", "/"]),
        pick("kind", ["postgres", "https", "ftp", "amqp"]), pick("mark", ["!", "$", "#", "", "."]), pick("fill", ["-", "=", "_", "x", "0", "A", "ab"]), draw("year", 9000).alias("year"), draw("more", 20).alias("more"),
        F.lpad(F.abs(F.xxhash64("id")).cast("string"), 19, "7").alias("number"),
    )
    drawn, at = common.stored(drawn, "drawn")
    c = F.col
    hexa, mixed, word = (lambda m: F.substring("hex", 1, m)), (lambda m: F.substring("mixed", 1, m)), (lambda k: c(f"w{k}"))
    prose, name, cold, quote = F.concat_ws(" ", "w4", "w3", "w0", F.lit("")), F.concat("name", "is"), c("harmless"), c("quote")
    joined, natural = F.concat("w0", "sep", "w1", "sep", "w2", "sep", "w3"), F.concat("w0", "w1", "w2", "w3")
    digits = F.substring(F.concat((c("more") % 9 + 1).cast("string"), c("number")), 1, F.lit(16) + c("more") % 4)
    short = F.concat(F.initcap("w1"), (c("year") + 100).cast("string"), "mark")
    site = F.concat("kind", F.lit("://"), "w2", F.lit(":"))
    # What stands where a secret would.
    holders = ["required", "changeme", "example", "undefined", "optional", "password", "your_token_here", "placeholder", "xxxxxxxxxx", "disabled", "env.TOKEN", "expired", "<redacted>"]
    cases = [
        (F.concat(F.lit("AKIA"), F.upper(mixed(16))), prose, F.lit(" "), 1), (mixed(24), name, quote, 1), (hexa(40), name, quote, 1), (hexa(18), name, F.lit(" "), 1),
        (mixed(40), prose, quote, 1), (F.concat(F.lit("ghp_"), mixed(36)), prose, quote, 1), (hexa(32), name, quote, 1), (F.concat(F.lit("AKIA"), F.upper(mixed(16))), name, F.lit(" "), 1),
        (mixed(8), name, quote, 1), (short, name, quote, 1), (mixed(12), site, F.lit("@host"), 1),
        (natural, prose, F.lit(" "), 0), (joined, prose, F.lit("."), 0), (hexa(40), cold, F.lit(" "), 0),
        (digits, prose, F.lit(" "), 0), (F.expr("repeat(fill, 20 + more)"), F.lit("\n"), F.lit("\n"), 0),
        (F.expr("concat_ws('-', substr(hex, 1, 8), substr(hex, 9, 4), substr(hex, 13, 4), substr(hex, 17, 4), substr(hex, 21, 12))"), cold, F.lit(" "), 0), (natural, F.concat(prose, F.lit("https://")), F.lit("."), 0),
        (F.upper(natural), prose, F.lit("!"), 0), (F.element_at(F.array(*map(F.lit, holders)), c("year") % len(holders) + 1), name, quote, 0), (word(1), name, F.lit(" "), 0), (joined, name, F.lit("."), 0),
    ]

    out = None
    for k, case in reversed(list(enumerate(cases))):
        one = F.struct(*((x if isinstance(x, Column) else F.lit(x)).alias(n) for n, x in zip(("candidate", "before", "after", "label"), case, strict=True)))
        out = F.when(F.col("id") % len(cases) == k, one).otherwise(one if out is None else out)
    made, _ = common.stored(drawn.select(out.alias("x")).select("x.*"), "made")
    common.drop(spark, at)
    return made


def plain_findings(docs: DataFrame, n: int = PLAIN) -> DataFrame:
    """Up to n false findings of the documents: runs of letters or digits alone that no telling name precedes."""
    df = docs.select(F.col("text").alias("_text")).filter(F.col("_text").rlike(RUN))
    df = df.select(F.regexp_extract_all("_text", F.lit(RUN), F.lit(0)).alias("c"), F.split("_text", RUN, -1).alias("p"))
    df = df.select("p", F.posexplode("c").alias("k", "candidate")).filter(F.col("candidate").rlike("^([A-Za-z]+|[0-9]+)$"))
    df = df.select("candidate", F.substring(F.col("p")[F.col("k")], -BEFORE, BEFORE).alias("before"), F.substring(F.col("p")[F.col("k") + 1], 1, AFTER).alias("after"))
    df = df.filter(~F.col("before").rlike(_HOT))
    one = df.groupBy(F.pmod(F.xxhash64("candidate"), F.lit(n)).alias("_k")).agg(F.min(F.struct("candidate", "before", "after")).alias("x"))
    return one.select("x.*", F.lit(0).alias("label"))


def training_findings(docs: DataFrame) -> DataFrame:
    return made_findings(docs.sparkSession).unionByName(plain_findings(docs))


class Forest:
    """trees: for each a map from node (1; children 2k and 2k+1) to ("split", feature, threshold) or ("leaf", value).
    ratios: the transition model."""

    def __init__(self, trees: list[dict[int, tuple]], ratios: dict[str, float]):
        self.trees, self.ratios = trees, ratios

    def _tables(self) -> tuple[list[int], list[float], list[float]]:
        """Of all trees, node by node in one row of 2**(depth + 1) cells a tree: the feature asked, its threshold, and the value. What is
        below a leaf goes left and has the leaf's value."""
        wide = 2 << self.depth
        ask, edge, value = [0] * (wide * len(self.trees)), [float("inf")] * (wide * len(self.trees)), [0.0] * (wide * len(self.trees))
        for t, tree in enumerate(self.trees):
            for k in range(1, wide):
                what = tree.get(k)
                if what is None or what[0] == "leaf":
                    value[t * wide + k] = what[1] if what else value[t * wide + k // 2]
                else:
                    ask[t * wide + k], edge[t * wide + k] = FEATURES.index(what[1]), what[2]
        return ask, edge, value

    @property
    def depth(self) -> int:
        return max(k.bit_length() for tree in self.trees for k in tree) - 1

    def probability(self, f) -> Column:
        """Mean of the trees' leaves; f(name) gives a feature's column."""
        ask, edge, value = (F.lit(x) for x in self._tables())
        wide = 2 << self.depth
        values = F.array(*(f(n) for n in FEATURES))

        def leaf(t: Column) -> Column:
            def down(node: Column, _: Column) -> Column:
                at = t * wide + node + 1
                return node * 2 + (F.element_at(values, F.element_at(ask, at) + 1) > F.element_at(edge, at)).cast("int")

            node = F.aggregate(F.sequence(F.lit(1), F.lit(self.depth)), F.lit(1), down) if self.depth else F.lit(1)
            return F.element_at(value, t * wide + node + 1)

        return F.round(F.aggregate(F.sequence(F.lit(0), F.lit(len(self.trees) - 1)), F.lit(0.0), lambda total, t: total + leaf(t)) / len(self.trees), 6)

    def of(self, values: dict[str, float]) -> float:
        """The same for one finding's values, in Python; for tests."""
        total = 0.0
        for tree in self.trees:
            node = 1
            while tree[node][0] == "split":
                node = 2 * node + (values[tree[node][1]] > tree[node][2])
            total += tree[node][1]
        return round(total / len(self.trees), 6)


def _mixed(*parts: int) -> int:
    x = 0x9E3779B9
    for p in parts:
        x = (x ^ p) * 0x85EBCA6B % (1 << 32)
        x ^= x >> 13
    return x


def _clean(labelled: DataFrame) -> DataFrame:
    rows = labelled.filter("candidate IS NOT NULL AND length(candidate) > 0 AND label IN (0, 1)").select("candidate", F.coalesce("before", F.lit("")).alias("before"), F.coalesce("after", F.lit("")).alias("after"), F.col("label").cast("int").alias("label"))
    return rows.withColumn("key", F.xxhash64("candidate", "before", "after"))


def _tested() -> Column:
    return F.pmod(F.xxhash64("key"), F.lit(HELD_OUT)) == 0


def report(labelled: DataFrame, forest: Forest) -> DataFrame:
    """One row on the findings that taught nothing: n, secrets, precision, recall."""
    rows = _clean(labelled).filter(_tested()).select("label", features(F.col("candidate"), F.col("before"), F.col("after"), forest.ratios).alias("f"))
    rows = rows.select("label", (forest.probability(lambda n: F.col("f")[n]) >= THRESHOLD).cast("int").alias("said"))
    both = F.sum(F.col("label") * F.col("said"))
    return rows.agg(F.count("*").alias("n"), F.sum("label").alias("secrets"), (both / F.sum("said")).alias("precision"), (both / F.sum("label")).alias("recall"))


def grown(labelled: DataFrame, trees: int = TREES, depth: int = DEPTH) -> Forest:
    """Each tree sees rows with Poisson-like weights 0 to 3 drawn from their hash, and at each node TRIED features."""
    spark = labelled.sparkSession
    labelled, labelled_at = common.stored(_clean(labelled).filter(~_tested()), "labelled")
    ratios = transitions(labelled)
    rows, bare_at = common.stored(labelled.select("key", "label", features(F.col("candidate"), F.col("before"), F.col("after"), ratios).alias("f")), "findings")
    spots = [k / BINS for k in range(1, BINS)]
    cuts = rows.agg(*(F.percentile_approx(f"f.{n}", spots, 10000).alias(n) for n in FEATURES)).first()
    if cuts[0] is None:
        common.drop(spark, labelled_at, bare_at)
        return Forest([{1: ("leaf", 0.5)}], ratios)
    cuts = {n: sorted(set(cuts[n])) for n in FEATURES}
    # A feature's bin is the number of its cuts below the value.
    bins = F.array(*(sum((F.when(F.col(f"f.{n}") > c, 1).otherwise(0) for c in cuts[n]), F.lit(0)) for n in FEATURES))
    draw = F.pmod(F.xxhash64("key", "tree"), F.lit(1000))
    weight = F.when(draw < 368, 0).when(draw < 736, 1).when(draw < 920, 2).otherwise(3)
    rows = rows.select("key", "label", bins.alias("bins"), F.explode(F.sequence(F.lit(0), F.lit(trees - 1))).alias("tree")).withColumn("w", weight).filter("w > 0")
    rows, at = common.stored(rows.select("tree", F.lit(1).alias("node"), "label", "w", "bins"), "nodes")
    common.drop(spark, labelled_at, bare_at)
    out: list[dict[int, tuple]] = [{} for _ in range(trees)]
    for level in range(depth + 1):
        counts = rows.select("tree", "node", "label", "w", F.posexplode("bins").alias("feature", "bin")).groupBy("tree", "node", "feature", "bin").agg(F.sum("w").alias("n"), F.sum(F.col("w") * F.col("label")).alias("y")).collect()
        nodes: dict[tuple[int, int], dict[int, list]] = {}
        for r in counts:
            nodes.setdefault((r.tree, r.node), {}).setdefault(r.feature, []).append((r.bin, r.n, r.y))
        splits = []
        for (t, k), by in sorted(nodes.items()):
            n, y = (sum(x[i] for x in by[0]) for i in (1, 2))
            best = None
            if level < depth and 0 < y < n:
                tried = sorted(range(len(FEATURES)), key=lambda f: _mixed(t, k, f))[:TRIED]  # noqa: B023
                for f in tried:
                    left_n = left_y = 0
                    for b, bn, by_ in sorted(by[f])[:-1]:
                        left_n, left_y = left_n + bn, left_y + by_
                        right_n, right_y = n - left_n, y - left_y
                        impurity = left_y * (left_n - left_y) / left_n + right_y * (right_n - right_y) / right_n
                        if b < len(cuts[FEATURES[f]]) and (best is None or impurity < best[0] - 1e-12):
                            best = (impurity, f, b)
            if best is None:
                out[t][k] = ("leaf", y / n)
            else:
                out[t][k] = ("split", FEATURES[best[1]], cuts[FEATURES[best[1]]][best[2]])
                splits.append((t, k, best[1], best[2]))
        if not splits:
            break
        table = spark.sql("SELECT * FROM VALUES " + ", ".join(map(str, splits)) + " AS s(tree, node, split, edge)")  # trees * 2**depth rows at most
        below = rows.join(F.broadcast(table), ["tree", "node"])
        below = below.select("tree", (F.col("node") * 2 + (F.element_at("bins", F.col("split") + 1) > F.col("edge")).cast("int")).alias("node"), "label", "w", "bins")
        rows, next_at = common.stored(below, "nodes")
        common.drop(spark, at)
        at = next_at
    common.drop(spark, at)
    return Forest([t or {1: ("leaf", 0.5)} for t in out], ratios)


def _scored(docs: DataFrame, forest: Forest) -> DataFrame:
    """docs, whose column _text has no null, with _pieces between candidates and _found, an array of them."""
    cands, pieces = F.col("_cands"), F.col("_pieces")
    df = docs.withColumn("_cands", F.regexp_extract_all("_text", F.lit(CANDIDATE), F.lit(0))).withColumn("_pieces", F.split("_text", CANDIDATE, -1))
    lengths = F.transform(cands, lambda c, i: F.struct(F.length(pieces[i]).alias("p"), F.length(c).alias("c")))
    starts = F.aggregate(lengths, F.struct(F.lit(0).alias("at"), F.array().cast("array<int>").alias("starts")), lambda acc, x: F.struct((acc["at"] + x["p"] + x["c"]).alias("at"), F.concat(acc["starts"], F.array(acc["at"] + x["p"])).alias("starts")))["starts"]
    df = df.withColumn("_starts", starts)
    seen = F.transform(cands, lambda c, i: F.struct(i.alias("finding"), c.alias("candidate"), features(c, F.substring(pieces[i], -BEFORE, BEFORE), F.substring(pieces[i + 1], 1, AFTER), forest.ratios).alias("f")))
    df = df.withColumn("_seen", seen)
    found = F.transform("_seen", lambda x: F.struct(x["finding"].alias("finding"), x["candidate"].alias("candidate"), forest.probability(lambda n: x["f"][n]).alias("probability")))
    return df.withColumn("_found", found)


def findings(docs: DataFrame, forest: Forest) -> DataFrame:
    """doc_id, finding, start (in characters), length, candidate, probability, is_secret for each candidate."""
    df = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").alias("_text")).filter(F.col("_text").rlike(CANDIDATE))
    df = _scored(df, forest).select("doc_id", "_starts", F.inline("_found"))
    return df.select("doc_id", "finding", F.element_at("_starts", F.col("finding") + 1).alias("start"), F.length("candidate").alias("length"), "candidate", "probability", (F.col("probability") >= THRESHOLD).alias("is_secret"))


def redacted(docs: DataFrame, forest: Forest, mask: str = MASK) -> DataFrame:
    """docs, all rows and columns, with secrets masked in text; n_chars follows where there is one."""
    df = _scored(common.rowed(docs).select("row", F.col("text").alias("_text")), forest)
    parts = F.transform("_found", lambda x: F.concat(F.when(x["probability"] >= THRESHOLD, F.lit(mask)).otherwise(x["candidate"]), F.col("_pieces")[x["finding"] + 1]))
    text = F.when(F.size("_cands") > 0, F.concat(F.col("_pieces")[0], F.array_join(parts, ""))).otherwise(F.col("row")["text"])
    df = df.select("row", text.alias("_masked"), (F.size("_cands") > 0).alias("_any"))
    columns = [F.col("row")[c].alias(c) for c in docs.columns]
    for k, c in enumerate(docs.columns):
        if c == "text":
            columns[k] = F.col("_masked").alias(c)
        elif c == "n_chars":
            columns[k] = F.when(F.col("_any"), F.length("_masked")).otherwise(F.col("row")[c]).cast(docs.schema[c].dataType).alias(c)
    return df.select(*columns)


def op1(spark, sf_dir: str) -> DataFrame:
    docs = common.table(spark, sf_dir, "documents")
    found = findings(docs, grown(training_findings(docs)))
    return found.withColumn("candidate_sha256", F.sha2("candidate", 256)).drop("candidate")
