"""The worked example: fourteen people; links of our own that give all published counts."""

from tierules.model import Network, NetworkSpec

# People as (id, sex, race, education), and undirected links.
PEOPLE = [
    (1, "F", "Asian", "Grad"), (2, "F", "Latino", "Grad"), (3, "F", "White", "Grad"), (4, "F", "Asian", "College"), (5, "F", "White", "College"), (6, "F", "Asian", "High School"), (7, "F", "Latino", "High School"),
    (8, "M", "Asian", "Grad"), (9, "M", "Latino", "Grad"), (10, "M", "White", "Grad"), (11, "M", "Latino", "College"), (12, "M", "White", "College"), (13, "M", "Asian", "High School"), (14, "M", "White", "High School"),
]
LINKS = "1-9 1-10 1-11 2-8 3-10 3-12 4-9 4-12 5-8 5-12 5-7 6-11 6-14 7-13 7-11"


def network(spark, mirrored=True):
    nodes = spark.createDataFrame(PEOPLE, "node_id long, SEX string, RACE string, EDU string")
    pairs = [tuple(map(int, x.split("-"))) for x in LINKS.split()]
    if mirrored:
        pairs += [(b, a) for a, b in pairs]
    edges = spark.createDataFrame([(a, b, "dates") for a, b in pairs], "src long, dst long, TYPE string")
    return Network(nodes, edges, NetworkSpec(("SEX", "RACE", "EDU"), ("TYPE",), frozenset({"EDU"})))
