"""Schema graphs to work with: a small campus, commerce over the given tables, and synthetic ones of any size."""

from __future__ import annotations

import random

from pyspark.sql import SparkSession

from gapfill.functions.kinds import ASSOC, HAS, ISA
from gapfill.sources.schema_graph import SchemaGraph

PRIMITIVES = ("I", "R", "C", "B", "D", "V")  # integers, reals, strings, booleans, timestamps, vectors

CAMPUS = [
    ("student", ISA, "person"), ("grad", ISA, "student"), ("employee", ISA, "person"), ("teacher", ISA, "employee"),
    ("staff", ISA, "employee"), ("professor", ISA, "teacher"), ("instructor", ISA, "teacher"), ("ta", ISA, "instructor"),
    ("ta", ISA, "grad"), ("student", ASSOC, "course", "take", "student"), ("teacher", ASSOC, "course", "teach", "teacher"),
    ("department", ASSOC, "student"), ("department", HAS, "professor"), ("university", HAS, "department"),
    ("person", ASSOC, "C", "name"), ("person", ASSOC, "I", "ssn"), ("course", ASSOC, "C", "name"),
    ("department", ASSOC, "C", "name"), ("university", ASSOC, "C", "name"),
]

COMMERCE = [
    ("region", HAS, "nation"), ("nation", ASSOC, "party"), ("customer", ISA, "party"), ("supplier", ISA, "party"),
    ("customer", ASSOC, "orders"), ("orders", HAS, "lineitem"), ("lineitem", ASSOC, "part"), ("lineitem", ASSOC, "supplier"),
    ("customer", ASSOC, "event"), ("purchase", ISA, "event"), ("click", ISA, "event"), ("view", ISA, "event"),
    ("signup", ISA, "event"), ("error_event", ISA, "event"), ("open_order", ISA, "orders"), ("urgent_order", ISA, "orders"),
    ("urgent_open_order", ISA, "open_order"), ("urgent_open_order", ISA, "urgent_order"), ("returned_line", ISA, "lineitem"),
    ("document", ISA, "text_item"), ("benchmark_item", ISA, "text_item"), ("turn", ISA, "text_item"),
    ("labeled_document", ISA, "document"), ("conversation", HAS, "turn"), ("source", HAS, "document"),
    ("language", HAS, "document"), ("document", HAS, "embedding"), ("document", HAS, "page"),
    ("region", ASSOC, "C", "name"), ("nation", ASSOC, "C", "name"), ("party", ASSOC, "C", "name"), ("part", ASSOC, "C", "name"),
    ("party", ASSOC, "R", "acctbal"), ("part", ASSOC, "C", "brand"), ("part", ASSOC, "R", "retailprice"), ("part", ASSOC, "I", "size"),
    ("customer", ASSOC, "C", "mktsegment"), ("orders", ASSOC, "R", "totalprice"), ("orders", ASSOC, "C", "orderpriority"),
    ("lineitem", ASSOC, "R", "quantity"), ("lineitem", ASSOC, "R", "extendedprice"), ("event", ASSOC, "R", "value"),
    ("event", ASSOC, "C", "event_type"), ("event", ASSOC, "D", "ts"), ("text_item", ASSOC, "C", "text"), ("document", ASSOC, "C", "text"),
    ("document", ASSOC, "C", "lang"), ("labeled_document", ASSOC, "I", "quality"), ("labeled_document", ASSOC, "B", "toxic"),
    ("page", ASSOC, "C", "url"), ("page", ASSOC, "C", "html"), ("turn", ASSOC, "C", "role"), ("embedding", ASSOC, "I", "label"),
]

#: The ten sample expressions with the paths that their author means.
SAMPLE_EXPRESSIONS = [
    ("Q1", "customer", "name"), ("Q2", "urgent_open_order", "name"), ("Q3", "region", "acctbal"), ("Q4", "lineitem", "name"),
    ("Q5", "labeled_document", "text"), ("Q6", "conversation", "text"), ("Q7", "nation", "lineitem"), ("Q8", "part", "region"),
    ("Q9", "purchase", "acctbal"), ("Q10", "region", "part"),
]
INTENTS = [
    ("Q1", "customer@>party.name"),
    ("Q2", "urgent_open_order@>open_order@>orders.customer@>party.name"),
    ("Q2", "urgent_open_order@>urgent_order@>orders.customer@>party.name"),
    ("Q3", "region$>nation.party.acctbal"),
    ("Q4", "lineitem.part.name"), ("Q4", "lineitem.supplier@>party.name"),
    ("Q5", "labeled_document@>document.text"), ("Q6", "conversation$>turn@>text_item.text"),
    ("Q7", "nation.party<@supplier.lineitem"), ("Q7", "nation.party<@customer.orders$>lineitem"),
    ("Q8", "part.lineitem.supplier@>party.nation<$region"), ("Q9", "purchase@>event.customer@>party.acctbal"),
    ("Q10", "region$>nation.party<@supplier.lineitem.part"),
]
#: Requests that the event log stands for.
LOG_EXPRESSIONS = {"click": "Q1", "view": "Q4", "purchase": "Q9", "signup": "Q3", "error": "Q6"}
#: Where an event's `props` say which of the ten sample expressions it asks for: the last digit of the first whole number `k`.
ASKED_DIGIT = '"k": *[0-9]*([0-9]) *[,}]'


#: Declared graphs by application and name; they never change.
_DECLARED: dict[tuple[str, str], SchemaGraph] = {}


def _declared(spark: SparkSession, name: str, rows) -> SchemaGraph:
    key = spark.sparkContext.applicationId, name
    if key not in _DECLARED:
        _DECLARED[key] = SchemaGraph.from_rows(spark, rows, PRIMITIVES)
    return _DECLARED[key]


def campus(spark: SparkSession) -> SchemaGraph:
    return _declared(spark, "campus", CAMPUS)


def commerce(spark: SparkSession) -> SchemaGraph:
    return _declared(spark, "commerce", COMMERCE)


#: A schema of the published size whose expressions behave like the published experiment: long and narrow, with rare value
#: relationships and six classes that stand for auxiliary ones, each tied to four others near each other.
PUBLISHED = {"classes": 92, "relationships": 364, "extra": 1, "reach": 5, "names": 150, "hubs": 6, "ties": 4, "window": 10}
#: Classes that lie at least between the root of an expression and the owner of its target in that experiment.
PUBLISHED_DISTANCE = 30


def synthetic_rows(seed: int, classes: int = 92, relationships: int = 364, extra: int = 10, hubs: int = 0, reach: int = 8, names: int | None = None, ties: int = 12, window: int | None = None):
    """Relationship tuples of a random schema: a tree of local parents, some local associations across, value relationships up to the total.

    Parents lie up to `reach` classes away. `hubs` classes without meaning of their own are tied to `ties` others, of all classes or of a
    `window` of neighbours; they stand for auxiliary classes. Value relationships have five names, or `names` rare ones. The
    classes other than hubs do not depend on the hubs.
    """
    r = random.Random(seed)
    name = lambda i: f"c{i:05d}"
    rows, seen = [], set()

    def add(a: int, kind: int, b: int) -> None:
        if a != b and (a, b) not in seen and (b, a) not in seen:
            seen.add((a, b))
            rows.append((name(a), kind, name(b)))

    for i in range(1, classes):
        parent = r.randint(max(0, i - reach), i - 1)
        kind = r.choice((HAS, HAS, ISA, ASSOC))
        # a subclass points up to its parent, all others down from it
        add(i, kind, parent) if kind == ISA else add(parent, kind, i)
    for _ in range(extra):
        a = r.randrange(classes)
        add(a, ASSOC, min(classes - 1, max(0, a + r.choice((-1, 1)) * r.randint(2, 9))))
    tied = []
    if window is None:
        for h in range(hubs):
            tied += [(f"aux{h}", ASSOC, name(i)) for i in sorted(r.sample(range(classes), min(classes, ties)))]
    else:
        near = random.Random(seed + 1000)
        for h in range(hubs):
            at = round(h * (classes - window) / max(1, hubs - 1))
            tied += [(f"aux{h}", ASSOC, name(i)) for i in sorted(near.sample(range(at, at + window), ties))]
    left = max(0, relationships - 2 * len(rows) - 2 * len(tied))
    if names is None:
        pairs = [(name(i), v) for i in range(classes) for v in ("label", "amount", "code", "note", "unit")]
        r.shuffle(pairs)
        owned = sorted(pairs[:left])
    else:
        owned = sorted({(name(r.randrange(classes)), f"v{k % names:03d}") for k in range(left)})
    return [*rows, *tied, *((c, ASSOC, "C", v) for c, v in owned)]


def synthetic(spark: SparkSession, seed: int, classes: int = 92, relationships: int = 364, **shape) -> SchemaGraph:
    return SchemaGraph.from_rows(spark, synthetic_rows(seed, classes, relationships, **shape), PRIMITIVES)


def synthetic_expressions(seed: int, rows, n: int = 10, distance: int = 0) -> list[tuple[str, str, str]]:
    """Expressions between random classes and value relationships of a synthetic schema, at least `distance` classes apart."""
    r = random.Random(seed * 7919 + 1)
    roots = sorted({x[0] for x in rows if not x[0].startswith("aux")})
    owners = sorted({(x[0], x[3]) for x in rows if len(x) > 3})
    out: list[tuple[str, str, str]] = []
    while len(out) < n:
        root, (owner, target) = r.choice(roots), r.choice(owners)
        if not distance or (root[0] == owner[0] == "c" and abs(int(root[1:]) - int(owner[1:])) >= distance):
            out.append((f"S{seed}_{len(out)}", root, target))
    return out
