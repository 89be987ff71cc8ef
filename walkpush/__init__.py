"""A Spark-native engine for personalized PageRank on very large graphs."""


def batch_ids(g, count: int) -> list[int]:
    """`count` sources evenly spaced in id order among the even vertices with out-edges: the user's query set."""
    from walkpush.session import evenly

    return evenly(g.vertices.where("v % 2 = 0 and out_deg > 0").select("v"), count)
