"""Texts of no learned language are rejected; clean texts that were not learned from stay."""

import random
import string

FOREIGN = [
    "Kaikki ihmiset syntyvät vapaina ja tasavertaisina arvoltaan ja oikeuksiltaan. Heille on annettu järki ja omatunto, ja heidän on toimittava toisiaan kohtaan veljeyden hengessä.",
    "Wszyscy ludzie rodzą się wolni i równi pod względem swej godności i swych praw. Są oni obdarzeni rozumem i sumieniem i powinni postępować wobec innych w duchu braterstwa.",
    "Bütün insanlar hür, haysiyet ve haklar bakımından eşit doğarlar. Akıl ve vicdana sahiptirler ve birbirlerine karşı kardeşlik zihniyeti ile hareket etmelidirler.",
]


def junk():
    r = random.Random(3)
    return ["".join(r.choice(string.ascii_lowercase + " ") for _ in range(600)), " ".join(r.choice(["#", "$%", "9", "12", "a", "x", "||", "q", "--"]) for _ in range(200))]


def test_rejection(spark):
    from pyspark.sql import functions as F

    from series_pyramid.llm.common import table
    from series_pyramid.llm.op2_language import fit, held_out, identify

    docs = table(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text", "lang")
    model = fit(docs.where(~held_out()))
    odd = spark.createDataFrame(list(enumerate(FOREIGN + junk())), "doc_id long, text string")
    assert [r["doc_id"] for r in identify(odd, model).where("NOT rejected").collect()] == []
    clean = identify(docs.where(held_out() & F.col("text").rlike(r"\p{L}")), model)
    n, lost = clean.agg(F.count(F.lit(1)), F.count_if(F.col("rejected"))).first()
    assert n > 200 and lost <= 0.02 * n


def test_a_language_of_one_row(spark):
    from series_pyramid.llm.op2_language import fit, identify

    rows = spark.createDataFrame([(0, "one two three", "en")], "doc_id long, text string, lang string")
    assert [(r["lang_pred"], r["rejected"]) for r in identify(rows, fit(rows)).collect()] == [("en", False)]
