from ringscan.llm import licenses


def found(spark, texts, **known):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r.licenses for r in licenses.scan(docs, **known).orderBy("doc_id").collect()]


def test_notices_headers_and_tags(spark):
    filler = "some words before and after it " * 40
    gpl = licenses.TEMPLATES["gpl-2.0"][0]
    mit = licenses.TEMPLATES["mit"][2]
    texts = [filler + mit + filler, gpl, gpl.replace("version 2", "version 3"), "/* SPDX-License-Identifier: MIT */", "Released under the MIT License, see the file.", "Licensed under CC BY-NC-SA 4.0.", None, "", "mit", filler]
    assert found(spark, texts) == ["mit", "gpl-2.0", "gpl-3.0", "mit", "mit", "cc-by-nc-sa-4.0", "", "", "", ""]


def test_own_notice_of_any_length_at_any_place(spark):
    notice = " ".join(f"term{i}" for i in range(77))
    texts = [" ".join(f"w{i}" for i in range(n)) + " " + notice for n in (0, 5, 64, 127, 200)]
    assert found(spark, texts, known={"own": notice}) == ["own"] * 5


def test_wrapped_notices(spark):
    header = "# Licensed under the\n# Apache License,\n# Version 2.0."
    assert found(spark, ["Released under\nthe MIT License.", header, "x\n" * 50 + header]) == ["mit", "apache-2.0", "apache-2.0"]
