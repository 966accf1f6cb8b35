"""Column functions over sibling arrays, bags and labels."""

from __future__ import annotations

from itertools import permutations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

BLANK = "*"


def md5_60(col: Column) -> Column:
    """First 60 bits of md5, as other engines compute it too."""
    return F.conv(F.substring(F.md5(col), 1, 15), 16, 10).cast("long")


def code_of(col: Column, mode: str) -> Column:
    """Label code; a null (blank) has code 0, and a true 0 becomes 1."""
    if mode == "label":
        return F.coalesce(col, F.lit(BLANK))
    h = md5_60(col) if mode == "md5" else F.xxhash64(col)
    return F.when(col.isNull(), F.lit(0)).when(h == 0, F.lit(1)).otherwise(h).cast("long")


def pad(labels: Column, w) -> Column:
    """Blanks (nulls) at the end of a sibling array of fewer than w labels."""
    return F.concat(labels, F.array_repeat(F.lit(None).cast("string"), F.greatest(F.lit(w) - F.size(labels), F.lit(0))))


def ring(labels: Column, start: Column, n) -> Column:
    """n slots of a circular array from ``start`` on."""
    return F.transform(F.sequence(F.lit(0), F.lit(n) - 1), lambda d: F.get(labels, (start + d) % F.size(labels)))


def windows(labels: Column, w: int) -> Column:
    """One window of w slots for each slot of the padded, circular sibling array."""
    slots = pad(labels, w)
    return F.transform(F.sequence(F.lit(0), F.size(slots) - 1), lambda i: ring(slots, i, w))


def choices(w: int, q: int, anchor: str) -> list[tuple[int, ...]]:
    """Places of a base's labels within a window, counted from its start slot."""
    rest = list(permutations(range(1, w), q - 1))
    if anchor == "first":
        return [(0, *r) for r in rest]
    return sorted({(*r[:k], 0, *r[k:]) for r in rest for k in range(q)})


def window_bases(labels: Column, w: int, q: int = 2, anchor: str = "first", padded: bool = True, wrap: bool = True) -> Column:
    """Bases of all windows: the start slot with every ordered choice of q - 1 further slots."""
    slots = pad(labels, w) if padded else labels
    picks = choices(w, q, anchor)

    def at(i, d):
        k = i + F.lit(d)
        return F.get(slots, k % F.size(slots)) if wrap else F.get(slots, k)

    whole = lambda i, c: F.array(*(at(i, d) for d in c))
    if padded and wrap:
        return F.flatten(F.transform(F.sequence(F.lit(0), F.size(slots) - 1), lambda i: F.array(*(whole(i, c) for c in picks))))

    def fits(i, c):
        return (i + max(c) < F.size(slots)) if not wrap else F.lit(max(c)) < F.size(slots)

    nested = F.transform(
        F.sequence(F.lit(0), F.size(slots) - 1),
        lambda i: F.filter(F.array(*(F.when(fits(i, c), whole(i, c)) for c in picks)), lambda b: b.isNotNull()),
    )
    return F.flatten(nested)


def local_window_bases(labels: Column) -> Column:
    """Pairs of windows whose size is that of the sibling set's own optimum (q = 2)."""
    w = F.greatest(optimal_w(F.size(labels)), F.lit(2))
    slots = F.concat(labels, F.array_repeat(F.lit(None).cast("string"), F.greatest(w - F.size(labels), F.lit(0))))
    return F.flatten(
        F.transform(
            F.sequence(F.lit(0), F.size(slots) - 1),
            lambda i: F.transform(F.sequence(F.lit(1), w - 1), lambda d: F.array(F.get(slots, i), F.get(slots, (i + d) % F.size(slots)))),
        )
    )


def single_bases(labels: Column) -> Column:
    return F.transform(labels, lambda x: F.array(x))


def consecutive_bases(labels: Column, q: int = 2, padded: bool = False) -> Column:
    """Runs of q neighbours; ``padded``: with q - 1 blanks at both ends. Short sets give none if not padded."""
    blanks = F.array_repeat(F.lit(None).cast("string"), q - 1)
    s = F.concat(blanks, labels, blanks) if padded else labels
    return F.when(F.size(s) >= q, F.transform(F.sequence(F.lit(0), F.greatest(F.size(s) - q, F.lit(0))), lambda i: F.slice(s, i + 1, q))).otherwise(
        F.array().cast("array<array<string>>")
    )


def permutation_bases(labels: Column, q: int = 2) -> Column:
    """All ordered choices of q siblings at different places."""
    places = F.transform(F.sequence(F.lit(0), F.size(labels) - 1), lambda i: F.array(i))
    for _ in range(q - 1):
        grown = places
        places = F.flatten(
            F.transform(
                grown,
                lambda c: F.transform(
                    F.filter(F.sequence(F.lit(0), F.size(labels) - 1), lambda j: ~F.array_contains(c, j)), lambda j: F.concat(c, F.array(j))
                ),
            )
        )
    return F.transform(places, lambda c: F.transform(c, lambda i: F.get(labels, i)))


def optimal_w(f: Column) -> Column:
    """Window that encodes all sibling pairs of f siblings: half of f + 1, rounded up."""
    return F.ceil((f + 1) / F.lit(2)).cast("int")


def num_bases(f: Column, w, q: int = 2) -> Column:
    """Number of window bases of f siblings."""
    out = F.greatest(f, F.lit(w)).cast("long")
    for k in range(1, q):
        out = out * (F.lit(w) - k)
    return out


def falling_factorial(n: Column, k: int) -> Column:
    """n (n - 1) ... (n - k + 1): ordered choices of k of n."""
    out = F.lit(1).cast("long")
    for j in range(k):
        out = out * F.greatest(n - j, F.lit(0))
    return out


def variant_label(text: Column, path: str) -> Column:
    """The value at a path of JSON text as a label; null where the text is no JSON or lacks it."""
    return F.try_variant_get(F.try_parse_json(text), path, "string")


def bag_counts(array: Column) -> Column:
    """Distinct elements of an array with their counts, as a map."""
    return F.map_from_entries(F.transform(F.array_distinct(array), lambda x: F.struct(x.alias("key"), F.size(F.filter(array, lambda y: y == x)).cast("long").alias("value"))))


def map_bag_overlap(a: Column, b: Column) -> Column:
    zipped = F.map_zip_with(a, b, lambda _, x, y: F.least(F.coalesce(x, F.lit(0)), F.coalesce(y, F.lit(0))).cast("long"))
    return F.aggregate(F.map_values(zipped), F.lit(0).cast("long"), lambda s, x: s + x)


def map_bag_size(a: Column) -> Column:
    return F.aggregate(F.map_values(a), F.lit(0).cast("long"), lambda s, x: s + x)


def map_bag_distance(a: Column, b: Column) -> Column:
    return map_bag_size(a) + map_bag_size(b) - 2 * map_bag_overlap(a, b)


def map_bag_plus(a: Column, b: Column) -> Column:
    return F.map_zip_with(a, b, lambda _, x, y: F.coalesce(x, F.lit(0)) + F.coalesce(y, F.lit(0)))


def array_bag_intersect_size(a: Column, b: Column) -> Column:
    return map_bag_overlap(bag_counts(a), bag_counts(b))


def array_bag_symdiff_size(a: Column, b: Column) -> Column:
    return map_bag_distance(bag_counts(a), bag_counts(b))


def label_normalise(col: Column) -> Column:
    """Lower case, common accents folded, punctuation and runs of space removed."""
    folded = F.translate(F.lower(col), "áàâäãéèêëíìîïóòôöõúùûüñç", "aaaaaeeeeiiiiooooouuuunc")
    return F.trim(F.regexp_replace(F.regexp_replace(folded, "[^a-z0-9 ]", ""), " +", " "))


def qgrams(s: Column, q: int = 2, mark: str = "#") -> Column:
    """Character q-grams with q - 1 marks at both ends."""
    t = F.concat(F.lit(mark * (q - 1)), s, F.lit(mark * (q - 1)))
    return F.transform(F.sequence(F.lit(1), F.char_length(t) - q + 1), lambda i: F.substring(t, i, q)) if isinstance(q, int) else None


def bucket(x: Column, width: float) -> Column:
    return F.floor(x / F.lit(float(width))).cast("long")


def date_label(ts: Column) -> Column:
    return F.date_format(ts, "yyyy-MM-dd")


def year_label(ts: Column) -> Column:
    return F.date_format(ts, "yyyy")


def month_label(ts: Column) -> Column:
    return F.date_format(ts, "yyyy-MM")


def register(spark: SparkSession) -> None:
    """SQL functions over bags held as maps: tree_overlap, tree_distance, tree_normalised."""
    size = "aggregate(map_values({}), 0L, (s, x) -> s + x)"
    overlap = "aggregate(map_values(map_zip_with(a, b, (k, x, y) -> least(coalesce(x, 0L), coalesce(y, 0L)))), 0L, (s, x) -> s + x)"
    bag = "MAP<BIGINT, BIGINT>"
    for name, body, kind in (
        ("tree_overlap", overlap, "BIGINT"),
        ("tree_distance", f"{size.format('a')} + {size.format('b')} - 2 * {overlap}", "BIGINT"),
        ("tree_normalised", f"({size.format('a')} + {size.format('b')} - 2 * {overlap}) / CAST({size.format('a')} + {size.format('b')} AS DOUBLE)", "DOUBLE"),
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}(a {bag}, b {bag}) RETURNS {kind} RETURN {body}")
