"""The engine through SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from pagestream.functions import html as H
from pagestream.functions import urls as U
from pagestream.functions.sql import register
from pagestream.operators.pagekeys import with_page_key
from pagestream.sources import streams
from pagestream.sources.tables import load


def test_functions_in_sql(spark, sf_dir):
    register(spark, sf_dir)
    row = spark.sql("SELECT block_norm('A-b 1 É') AS n, block_hash('a') AS h, page_key('http://a.org/x?y#z', 'T') AS k, lcs_len(split('a b c', ' '), split('a c', ' ')) AS l").first()
    assert (row.n, row.k, row.l) == ("abé", "http://a.org/x", 2) and row.h == "0cc175b9c0f1b6a831c399e269772661"
    blocks = spark.sql("SELECT count(*) AS n, count(DISTINCT p.page_id) AS p FROM pages p, LATERAL html_blocks(p.html) b WHERE block_norm(b.text) <> ''").first()
    assert blocks.p == spark.table("pages").count() < blocks.n
    f1 = spark.sql("SELECT mean_f1(g, o) AS f FROM VALUES (split('a b', ' '), split('a b', ' ')), (split('a b', ' '), split('c', ' ')) t(g, o)").first().f
    assert f1 == 0.5


def test_page_key_in_sql_is_the_library_s(spark, sf_dir):
    for rules in ((), streams.RULES):
        register(spark, sf_dir, rules)
        own = with_page_key(load(spark, sf_dir, "pages"), U.Scheme(rules=rules)).select("page_id", "page_key")
        titled = load(spark, sf_dir, "pages").withColumn("title", H.title_of(F.col("html")))
        made = titled.select("page_id", F.expr("page_key(url, title)").alias("page_key"))
        assert own.exceptAll(made).count() == 0 and own.count() == made.count() == 50
