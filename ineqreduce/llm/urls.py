"""URL filter: listed rules first, then a path-template tree per host.

Listed rules name a host (with its subdomains) and a beginning of the path; the longest
that fits decides.  URLs that no rule fits are judged by what rules or given labels say of
similar ones.  Paths are cut into segments, and equal typed paths of a host are counted
once.  Level by level, segments that vary freely under one parent become a wildcard, and
branches whose labelled share of blocked pages does not differ from their siblings' by a
two-proportion test are merged.  A template is rejected where its purity, the smoothed share
of blocked labels, is high.  The fewer labels a template has of its own, the more weight has
what the same typed paths are on the other hosts of its domain, then what they are on all
hosts, then its host's share and the share of the whole: ``/de/{n}`` of a host without any
label is judged by the ``/de/{n}`` of its neighbours.

Rows are counted per host, path and segment before each shuffle; the joins of URLs with
their templates and of paths with their namesakes can be split, so one host or path may hold
most rows.

Defined cases: a null URL or one without ``://`` has an empty host and path and is judged
like any other; a null page_id is kept; repeated rows are judged each; an empty table gives
an empty result; with no labels at all nothing is blocked beyond the rules; other columns
are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Levels that grow whatever the labels say; below them only branches whose labels differ.
MAX_DEPTH = 6
#: Under one parent: more children than this vary freely, but for those with this share of its rows or other labels.
MAX_CHILDREN, OWN_BRANCH = 40, 0.05
SIMILAR_Z = 1.96
#: Labels that the next wider share counts as.
PRIOR_WEIGHT = 4.0
REJECT_AT = 0.8
#: Labels of a host's name, from its end, that make up its domain.
DOMAIN_LABELS = 2


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def name(self) -> str:
        return self.host + self.path


RULES = (
    Rule("allow", "org", "/"),
    Rule("block", "example.org", "/es/"),
    Rule("block", "example.org", "/en/1"),
    Rule("allow", "com", "/fr/"),
    Rule("block", "com", "/de/"),
)

_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
_URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"


def parts(pages: DataFrame) -> DataFrame:
    """page_id, host, path."""
    url = F.coalesce(F.col("url"), F.lit(""))
    return pages.select(
        "page_id", F.translate(F.regexp_extract(url, _URL, 1), _UPPER, _UPPER.lower()).alias("host"), F.regexp_extract(url, _URL, 2).alias("path")
    )


def rule_column(rules: tuple[Rule, ...]) -> Column:
    """Place of the fitting rule in ``rules``, the longest first; null if none fits."""
    out = None
    for k in sorted(range(len(rules)), key=lambda k: (-len(rules[k].name), k)):
        r = rules[k]
        fits = ((F.col("host") == r.host) | F.col("host").endswith(f".{r.host}")) & F.col("path").startswith(r.path)
        out = F.when(fits, k) if out is None else out.when(fits, k)
    return F.lit(None).cast("int") if out is None else out


def with_rules(urls: DataFrame, rules: tuple[Rule, ...]) -> DataFrame:
    at = urls.withColumn("__at", rule_column(rules))
    names = F.array(*[F.lit(r.name) for r in rules]) if rules else F.array(F.lit(""))
    verdicts = F.array(*[F.lit(r.verdict) for r in rules]) if rules else F.array(F.lit(""))
    return at.withColumns({"rule": F.get(names, F.col("__at")), "__said": F.get(verdicts, F.col("__at"))}).drop("__at")


def typed_segments() -> Column:
    """Segments of the path with numbers, hexadecimal codes and long ones typed."""
    return F.transform(
        F.array_remove(F.split("path", "/"), ""),
        lambda s: F.when(s.rlike(r"^\d+(\.[a-z]+)?$"), F.regexp_replace(s, r"^\d+", "{n}")).when(s.rlike(r"^[0-9A-Fa-f-]{8,}$"), "{h}").when(F.length(s) > 48, "{long}").otherwise(s),
    )


def _sums() -> list[Column]:
    return [F.sum(c).alias(c) for c in ("n", "labelled", "blocked")]



def _grow(paths: DataFrame, scratch: common.Scratch) -> DataFrame:
    """paths (host, segments, n, labelled, blocked) with their template."""
    depth = paths.agg(F.max(F.size("segments"))).first()[0] or 0
    rows = paths.withColumn("template", F.lit(""))
    ended: list[DataFrame] = []
    for d in range(depth):
        if d >= MAX_DEPTH:
            rows, over = _split_off(rows, d, scratch)
            ended.append(over)
            if rows.isEmpty():
                break
        here = rows.withColumn("segment", F.try_element_at("segments", F.lit(d + 1)))
        kids = here.where("segment is not null").groupBy("host", "template", "segment").agg(*_sums())
        parents = kids.groupBy("host", "template").agg(F.count("*").alias("kids"), *[F.sum(c).alias(f"all_{c}") for c in ("n", "labelled", "blocked")])
        both = kids.join(parents, ["host", "template"])
        others = F.col("all_labelled") - F.col("labelled")
        pooled = F.try_divide("all_blocked", "all_labelled")
        spread = F.sqrt(pooled * (1 - pooled) * (F.try_divide(F.lit(1), "labelled") + F.try_divide(F.lit(1), others)))
        gap = F.abs(F.try_divide("blocked", "labelled") - F.try_divide(F.col("all_blocked") - F.col("blocked"), others))
        similar, apart = gap <= SIMILAR_Z * spread, gap > SIMILAR_Z * spread  # null without labels on both sides
        varies = (F.col("kids") > MAX_CHILDREN) & (F.col("n") < OWN_BRANCH * F.col("all_n"))
        named = both.select("host", "template", "segment", F.when(varies & ~F.coalesce(apart, F.lit(False)), "*").when(F.col("kids") == 1, F.col("segment")).when(similar, "~").otherwise(F.col("segment")).alias("name"))
        grown = here.join(named, ["host", "template", "segment"], "left")
        rows = grown.select("host", "segments", "n", "labelled", "blocked", F.when(F.col("name").isNull(), F.col("template")).otherwise(F.concat("template", F.lit("/"), "name")).alias("template"))
        rows = scratch.keep(rows, f"level-{d}")
        if 0 < d < MAX_DEPTH:
            scratch.drop(f"level-{d - 1}")
    for over in ended:
        rows = rows.unionByName(over)
    return rows


def _split_off(rows: DataFrame, d: int, scratch: common.Scratch) -> tuple[DataFrame, DataFrame]:
    """Rows whose branch goes on below level ``d`` with labels that differ, and the others with their final template."""
    longer = F.size("segments") > d
    nodes = rows.where(longer).groupBy("host", "template").agg(F.count("*").alias("paths"), *_sums())
    mixed = nodes.where("paths > 1 and blocked > 0 and blocked < labelled").select("host", "template", F.lit(True).alias("mixed"))
    told = scratch.keep(rows.join(mixed, ["host", "template"], "left").withColumn("on", longer & F.col("mixed").isNotNull()), f"told-{d}")
    whole = F.when(longer, F.concat("template", F.lit("/{rest}"))).otherwise(F.col("template"))
    return told.where("on").select(*rows.columns), told.where("not on").withColumn("template", whole).select(*rows.columns)


def _smoothed(blocked: Column, labelled: Column, wider: Column) -> Column:
    return (blocked + PRIOR_WEIGHT * wider) / (labelled + PRIOR_WEIGHT)


def _purity(paths: DataFrame, assigned: DataFrame, scratch: common.Scratch) -> DataFrame:
    """host, template, share: each template's share of blocked labels, smoothed from the whole inwards."""
    whole = paths.agg(F.sum("labelled").alias("l"), F.sum("blocked").alias("b")).first()
    overall = F.lit(((whole["b"] or 0) + 0.0) / whole["l"] if whole["l"] else 0.0)
    domain = F.substring_index("host", ".", -DOMAIN_LABELS).alias("domain")
    said = paths.where("labelled > 0")
    hosts = paths.groupBy("host").agg(_smoothed(F.sum("blocked"), F.sum("labelled"), overall).alias("host_share"))
    everywhere = said.groupBy("segments").agg(F.sum("labelled").alias("all_l"), F.sum("blocked").alias("all_b"))
    near = said.groupBy(domain, "segments").agg(F.sum("labelled").alias("near_l"), F.sum("blocked").alias("near_b"))
    near, everywhere = scratch.keep(near, "near"), scratch.keep(everywhere, "everywhere")
    told = assigned.withColumn("domain", domain).join(near, ["domain", "segments"], "left").join(everywhere, "segments", "left").na.fill(0, ["all_l", "all_b", "near_l", "near_b"])
    # a template's namesakes elsewhere: its own labels count once, in the narrowest share
    sums = told.groupBy("host", "template").agg(
        F.sum("labelled").alias("l"), F.sum("blocked").alias("b"),
        F.sum(F.col("near_l") - F.col("labelled")).alias("nl"), F.sum(F.col("near_b") - F.col("blocked")).alias("nb"),
        F.sum(F.col("all_l") - F.col("near_l")).alias("al"), F.sum(F.col("all_b") - F.col("near_b")).alias("ab"),
    ).join(hosts, "host")
    share = F.col("host_share")
    for b, l in (("ab", "al"), ("nb", "nl"), ("b", "l")):
        share = _smoothed(F.col(b), F.col(l), share)
    return sums.select("host", "template", share.alias("share"))


def report(pages: DataFrame, rules: tuple[Rule, ...] = RULES, every: int = 5) -> dict[str, int]:
    """How verdicts without the rules' word compare with it, on the hosts (one in ``every``) that the tree is not told of."""
    urls = with_rules(parts(pages), rules)
    left_out = F.pmod(F.xxhash64("host", F.lit("left out")), F.lit(every)) == 0
    told = urls.withColumn("blocked", F.when(F.col("__said") == "block", 1).when(F.col("__said") == "allow", 0))
    labels = told.where(F.col("blocked").isNotNull() & ~left_out).select("page_id", "blocked")
    got = judged(pages, (), labels).select("page_id", F.col("verdict").alias("got"))
    both = told.where(F.col("blocked").isNotNull() & left_out).select("page_id", "blocked").join(got, "page_id")
    block = F.col("got") == "block"
    row = both.agg(F.count("*").alias("pages"), F.sum("blocked").alias("blocked"), F.count_if(block).alias("rejected"), F.count_if(block & (F.col("blocked") == 1)).alias("rightly")).first()
    return {k: row[k] or 0 for k in ("pages", "blocked", "rejected", "rightly")}


def judged(pages: DataFrame, rules: tuple[Rule, ...] = RULES, labels: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict, template, share; ``labels`` (page_id, blocked) add to what rules say."""
    scratch = common.Scratch(pages.sparkSession, "urls")
    urls = with_rules(parts(pages), rules).withColumn("segments", typed_segments())
    said = F.when(F.col("__said") == "block", 1).when(F.col("__said") == "allow", 0)
    if labels is not None:
        given = labels.groupBy("page_id").agg(F.max(F.col("blocked").cast("int")).alias("__label"))
        urls = urls.join(given, "page_id", "left")
        said = F.coalesce(said, "__label")
    urls = urls.withColumn("__say", said)
    paths = urls.groupBy("host", "segments").agg(F.count("*").alias("n"), F.count("__say").alias("labelled"), F.coalesce(F.sum("__say"), F.lit(0)).alias("blocked"))
    paths = scratch.keep(paths, "paths")
    assigned = _grow(paths, scratch)
    templates = _purity(paths, assigned, scratch)
    verdicts = scratch.keep(assigned.join(templates, ["host", "template"]).select("host", "segments", "template", "share"), "verdicts")
    return urls.join(verdicts, ["host", "segments"]).select(
        "page_id", "host", "path", "rule",
        F.coalesce("__said", F.when(F.col("share") >= REJECT_AT, "block").otherwise("allow")).alias("verdict"), "template", "share",
    )


def op5_url_templates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(spark.read.parquet(f"{sf_dir}/pages.parquet"))
