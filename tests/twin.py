"""A query beside its SQL twin."""

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def plain(rows, columns):
    order = sorted(columns)
    at = [list(columns).index(c) for c in order]

    def one(v):
        return repr(round(v, 6) + 0.0) if isinstance(v, float) else str(v)

    return order, sorted(tuple(one(r[i]) for i in at) for r in rows)


def same(spark, duck, query, sql):
    df = query(spark, SF)
    cur = duck.execute(sql)
    return plain(df.collect(), df.columns) == plain(cur.fetchall(), [c[0] for c in cur.description])
