"""Labelled findings for the secret scanner, made by rule for want of a reviewed set.

Formats of secrets in assignments, addresses and headers, and what scanners
commonly take for them. Any table of ``before``, ``match``, ``label`` (1: secret) can be
given to the scanner's training in their place. ``kind`` numbers the rule, so
that whole rules can be held out.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Findings made.
FINDINGS = 4000


def labelled_findings(spark: SparkSession, n: int = FINDINGS) -> DataFrame:
    """About ``n`` rows of ``before``, ``match``, ``label``, ``kind``, from hashes of a counter."""
    i = F.col("id")
    sha = lambda k: F.sha1(F.concat_ws(":", i, F.lit(k)).cast("binary"))
    b64 = lambda k: F.base64(F.unhex(F.sha2(F.concat_ws(":", i, F.lit(k)), 256)))
    url64 = lambda k: F.translate(b64(k), "+/=", "-_")
    alnum = lambda k, size: F.substring(F.regexp_replace(F.concat(b64(k), b64(k + 1)), "[^A-Za-z0-9]", ""), 1, size)
    letters = lambda k, size: F.substring(F.regexp_replace(F.concat(b64(k), b64(k + 1)), "[^A-Za-z]", ""), 1, size)
    digits = lambda k, size: F.lpad(F.pmod(F.xxhash64(i, F.lit(k)), F.lit(10**size)).cast("string"), size, "3")
    pick = lambda k, *of: F.get(F.array(*(F.lit(x) for x in of)), F.pmod(F.xxhash64(i, F.lit(k)), F.lit(len(of))).cast("int"))
    word = lambda k: pick(k, "thing", "report", "heretion", "index", "other", "schedule", "summary", "andthe", "image", "data")
    plain = lambda k: pick(k, "Correct", "Horse", "Battery", "Purple", "Monkey", "River", "Tiger", "Summer", "Winter", "Coffee", "Dragon", "Silver")
    name = pick(1, "token", "secret", "api_key", "API-KEY", "password", "auth_token", "access_key", "my secret", "db_passwd", "credential")
    name_ = F.regexp_replace(name, "[ -]", "_")
    assign = F.concat(name, pick(2, ' = "', "=", ": ", ": '", " := \"", ' "'))
    quoted = F.concat(pick(80, "password", "db_password", "secret", "passwd", "admin_pwd"), pick(81, ' = "', ": '", '="', ' := "'))
    address = F.concat(pick(82, "postgres", "mysql", "amqp", "https", "redis"), F.lit("://"), word(83), F.lit(":"))
    number = F.pmod(F.xxhash64(i), F.lit(10**9)).cast("string")
    loose = lambda k: pick(k, "X=", "value: ", "?k=", 'id = "', "see ", "thing ")
    rules = [
        (1, assign, sha(3)), (1, assign, b64(4)), (1, assign, alnum(5, 32)), (1, assign, alnum(6, 20)), (1, assign, F.concat(alnum(7, 12), F.lit("_"), alnum(8, 14))),
        (1, F.lit("Authorization: Bearer "), alnum(9, 40)), (1, loose(10), F.concat(F.lit("ghp_"), alnum(11, 36))),
        (1, loose(12), F.concat(F.lit("AKIA"), F.upper(alnum(13, 16)))), (1, loose(61), F.concat(F.lit("sk-"), sha(62))),
        (1, loose(84), F.concat(F.lit("xox"), pick(85, "b", "p", "a"), F.lit("-"), digits(86, 11), F.lit("-"), digits(87, 12), F.lit("-"), alnum(88, 24))),
        (1, loose(89), F.concat(F.lit("eyJ"), url64(90), F.lit(".eyJ"), url64(91), F.lit("."), url64(92))),
        (1, loose(93), F.concat(F.lit("AIza"), F.substring(url64(94), 1, 35))),
        (1, F.lit(""), F.concat(F.lit("-----BEGIN RSA PRIVATE KEY-----\n"), b64(95), F.lit("\n-----END RSA PRIVATE KEY-----"))),
        (1, assign, alnum(33, 8)), (1, assign, alnum(35, 12)), (1, assign, alnum(37, 15)), (1, assign, letters(39, 10)), (1, assign, letters(41, 20)),
        (1, assign, F.concat(alnum(43, 5), pick(45, "!", "#", "@", "$", "%"), alnum(46, 4))),
        (1, quoted, F.concat(plain(96), plain(97), plain(98), pick(99, "", "Staple", "Lamp", "7"))), (1, quoted, F.concat(plain(100), digits(101, 4), pick(102, "!", "?", "#"))),
        (1, F.concat(pick(103, "DB_PASSWORD", "ADMIN_PASSWD", "APP_SECRET"), F.lit("=")), F.concat(F.translate(plain(104), "oea", "034"), digits(105, 3))),
        (1, address, F.concat(alnum(106, 10))), (1, address, F.concat(plain(107), digits(108, 3))),
        (0, F.concat(pick(14, "commit ", "sha1: ", "rev=", "hash = \"", "md5 "), F.lit("")), sha(15)), (0, F.lit("sha256:"), F.sha2(F.concat(i, F.lit("s")), 256)),
        (0, F.concat(F.lit("https://site.example/"), word(16), F.lit("/")), F.concat_ws("/", word(17), word(18), F.concat(word(19), F.lit("-"), number))),
        (0, F.concat(word(20), F.lit(" ")), F.concat(word(21), word(22), number, word(23))), (0, F.concat(word(24), pick(25, " ", ", ", ": ")), F.lpad(F.concat(number, number), 16, "4")),
        (0, pick(26, "id=", "uuid: ", "id: ", "request "), F.regexp_replace(F.substring(sha(27), 1, 32), "^(.{8})(.{4})(.{4})(.{4})(.{12})$", "$1-$2-$3-$4-$5")),
        (0, assign, F.concat(pick(28, "your_", "my_", "example_", "test-", "change-"), pick(29, "token", "secret", "key", "password"), pick(30, "_here_123", "-0000000000", "_1234567890", "-xxxxxxxxxx1"))),
        (0, F.concat(word(31), F.lit(" ")), sha(32)),
        (0, pick(63, "", "export ", "set ", "- "), F.upper(F.concat_ws("_", word(64), pick(65, "long", "my", "main", "app"), name_, F.pmod(F.xxhash64(i, F.lit(66)), F.lit(3000)).cast("string")))),
        (0, pick(67, "", "def ", "self.", "("), F.concat_ws("_", word(68), pick(69, "long", "my", "main", "app"), word(70), F.pmod(F.xxhash64(i, F.lit(71)), F.lit(3000)).cast("string"))),
        (0, assign, pick(48, "changeme", "password", "required", "undefined", "disabled", "placeholder", "default", "internal", "string", "please", "optional", "expired")),
        (0, assign, F.concat(word(49), pick(50, "", "_", ".", "-"), word(51))), (0, assign, F.concat(pick(52, "get", "os", "self", "config", "settings", "$env"), pick(53, "_", "."), word(54))),
        (0, address, pick(109, "password", "secret", "example", "user", "changeme", "pass", "${PASSWORD}", "<password>")),
        (0, pick(110, "build ", "version ", "at ", "see "), F.concat(digits(111, 4), F.lit("-"), digits(112, 2), F.lit("-"), digits(113, 2), F.lit("T"), digits(114, 6))),
    ]
    rows = F.array(*(F.struct(F.lit(y).alias("label"), b.alias("before"), m.alias("match"), F.lit(k).alias("kind")) for k, (y, b, m) in enumerate(rules)))
    return spark.range(max(1, n // len(rules))).select(F.explode(rows).alias("f")).select("f.before", "f.match", "f.label", "f.kind")
