"""Licence scan by diagonal voting, in DataFrame functions only.

Every k-gram of words of a text is hashed and equi-joined to the positions at which the templates hold that k-gram:
whole notices and bodies of licences by three words, short phrases by two. A hit votes for the diagonal (text position
minus template position). Votes are summed for each diagonal, neighbouring diagonals of one template are merged (words
may have been put in or left out), and the merged span is verified by the share of the template's k-grams it holds. A span
that has lost no more than one word put in may fall short of that share, unless a better span overlaps it.

Defined results: a null text counts as empty; texts without words give zero counts, null positions, empty labels and
score 0; repeated rows are judged one by one; columns other than the two named ones are not read, so their names can't
clash. Templates are a fixed list in this file, so its size bounds the broadcast.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pixelmill.llm.common import LOWER, UPPER, row_id, table, text_of

#: Phrase and label of the base scan.
BASE_PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Texts of licences and notices in wide use, lower-cased and without punctuation, each with its label.
TEMPLATES = {
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files": "mit",
    "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files the software to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell copies of the software and to permit persons to whom the software is furnished to do so subject to the following conditions the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability fitness for a particular purpose and noninfringement in no event shall the authors or copyright holders be liable for any claim damages or other liability whether in an action of contract tort or otherwise arising from out of or in connection with the software or the use or other dealings in the software": "mit",
    "the software is provided as is without warranty of any kind express or implied including but not limited to the warranties of merchantability": "mit",
    "released under the mit license": "mit",
    "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted provided that the above copyright notice and this permission notice appear in all copies": "isc",
    "the software is provided as is and the author disclaims all warranties with regard to this software including all implied warranties of merchantability and fitness": "isc",
    "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met": "bsd",
    "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer redistributions in binary form must reproduce the above copyright notice this list of conditions and the following disclaimer in the documentation and or other materials provided with the distribution": "bsd",
    "this software is provided by the copyright holders and contributors as is and any express or implied warranties including but not limited to the implied warranties of merchantability and fitness for a particular purpose are disclaimed in no event shall the copyright holder or contributors be liable for any direct indirect incidental special exemplary or consequential damages including but not limited to procurement of substitute goods or services loss of use data or profits or business interruption however caused and on any theory of liability whether in contract strict liability or tort including negligence or otherwise arising in any way out of the use of this software even if advised of the possibility of such damage": "bsd",
    "neither the name of the copyright holder nor the names of its contributors may be used to endorse or promote products derived from this software without specific prior written permission": "bsd",
    "licensed under the apache license version 2 0": "apache",
    "you may not use this file except in compliance with the license": "apache",
    "licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license you may obtain a copy of the license at http www apache org licenses license 2 0 unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis without warranties or conditions of any kind either express or implied see the license for the specific language governing permissions and limitations under the license": "apache",
    "this work is licensed under the gnu general public license version 3": "gpl",
    "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license": "gpl",
    "this program is distributed in the hope that it will be useful but without any warranty without even the implied warranty of merchantability or fitness for a particular purpose see the gnu general public license for more details": "gpl",
    "you should have received a copy of the gnu general public license along with this program if not see http www gnu org licenses": "gpl",
    "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license": "lgpl",
    "gnu lesser general public license": "lgpl",
    "under the terms of the gnu affero general public license as published by the free software foundation": "agpl",
    "gnu affero general public license": "agpl",
    "mozilla public license version 2 0": "mpl",
    "this source code form is subject to the terms of the mozilla public license v 2 0 if a copy of the mpl was not distributed with this file you can obtain one at http mozilla org mpl 2 0": "mpl",
    "permission is granted to anyone to use this software for any purpose including commercial applications and to alter it and redistribute it freely subject to the following restrictions": "zlib",
    "this is free and unencumbered software released into the public domain anyone is free to copy modify publish use compile sell or distribute this software either in source code form or as a compiled binary for any purpose commercial or non commercial and by any means": "unlicense",
    "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license": "boost",
    "licensed under cc by 4 0": "cc-by",
    "licensed under cc by sa 4 0": "cc-by-sa",
    "licensed under cc by nc 4 0": "cc-by-nc",
    "licensed under cc by nd 4 0": "cc-by-nd",
    "licensed under cc by nc sa 4 0": "cc-by-nc-sa",
    "licensed under cc by nc nd 4 0": "cc-by-nc-nd",
    "creative commons attribution 4 0 international license": "cc-by",
    "creative commons attribution sharealike 4 0 international license": "cc-by-sa",
    "creative commons attribution noncommercial 4 0 international license": "cc-by-nc",
    "creative commons attribution noderivatives 4 0 international license": "cc-by-nd",
    "creative commons attribution noncommercial sharealike 4 0 international license": "cc-by-nc-sa",
    "creative commons attribution noncommercial noderivatives 4 0 international license": "cc-by-nc-nd",
    "all rights reserved": "proprietary",
}

#: Fixed value: ASCII characters that are not part of a word once A-Z is lower-cased.
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"

#: Templates of so many words or more vote by LONG_GRAM words, shorter ones by SHORT_GRAM.
LONG_WORDS, SHORT_GRAM, LONG_GRAM = 12, 2, 3
#: Share of a template's k-grams that a verified span holds.
MIN_SCORE = 0.85
#: k-grams that a word put in takes away from a short template, whose share may then be lower, down to LEAST_SCORE.
LOST_GRAMS, LEAST_SCORE = 1, 0.7
#: Diagonals of one template this near are merged.
MERGE_WORDS = 2


def words_of(text: Column) -> Column:
    """Words of a text, of which A-Z alone is lower-cased."""
    return F.array_remove(F.split(F.translate(text, UPPER, LOWER), NOT_WORD, -1), "")


def gram_words(phrase: str) -> int:
    return LONG_GRAM if len(phrase.split()) >= LONG_WORDS else SHORT_GRAM


def template_grams(phrases: dict[str, str], templates: dict[str, str]) -> list[tuple]:
    """(gram, its words, template id, position, grams in the template, label, whether it is a base phrase) for each k-gram of each template."""
    rows, ids = [], {}
    for base, source in ((True, phrases), (False, templates)):
        for phrase, label in source.items():
            words, k = phrase.split(), gram_words(phrase)
            if len(words) < k:
                raise ValueError(f"a template needs {k} words: {phrase!r}")
            t = ids.setdefault((base, phrase), len(ids))
            n = len(words) - k + 1
            rows += [(" ".join(words[i : i + k]), k, t, i, n, label, base) for i in range(n)]
    return rows


def gram_hash(words: Column, i: Column, k: int) -> Column:
    return F.xxhash64(*(words[i + j] for j in range(k)))


def license_spans(spark: SparkSession, words: DataFrame, phrases: dict[str, str], templates: dict[str, str], merge_words: int = MERGE_WORDS) -> DataFrame:
    """Votes of all rows of ``words`` (rid, words, more columns kept by rid): a row for each span and at least one for each rid.

    Columns: rid, the other columns of words but the words, t_label, t_base, first_word, last_word
    (starts of the first and last k-gram), held (template positions held), t_grams. Rows without a
    span have nulls.
    """
    keep = [c for c in words.columns if c not in ("rid", "words")]
    rows = template_grams(phrases, templates)
    grams = spark.createDataFrame(rows, "t_gram string, t_k int, t_id int, t_pos int, t_grams int, t_label string, t_base boolean")
    w = F.col("words")

    def places(k: int) -> Column:
        """(k, pos, gram) of the k-grams of a text that some template holds: only these are worth a row. A set of hashes tells most of the others apart, the join by the words themselves decides."""
        known = [h for (h,) in spark.createDataFrame(sorted({tuple(r[0].split()) for r in rows if r[1] == k}), [f"w{i}" for i in range(k)]).select(F.xxhash64(*(f"w{i}" for i in range(k)))).collect()] if any(r[1] == k for r in rows) else []
        starts = F.when(F.size(w) >= k, F.sequence(F.lit(0), F.size(w) - k))
        hits = F.filter(starts, lambda i: gram_hash(w, i, k).isin(known)) if known else F.filter(starts, lambda i: F.lit(False))
        return F.coalesce(F.transform(hits, lambda i: F.struct(F.lit(k).alias("k"), i.alias("pos"), F.array_join(F.slice(w, i + 1, k), " ").alias("gram"))), none)

    none = F.expr("cast(array() as array<struct<k:int,pos:int,gram:string>>)")
    each = words.select("rid", *keep, F.explode_outer(F.concat(places(SHORT_GRAM), places(LONG_GRAM))).alias("at")).select("rid", *keep, "at.*")
    hits = each.join(F.broadcast(grams), (F.col("k") == F.col("t_k")) & (F.col("gram") == F.col("t_gram")), "left")
    votes = hits.groupBy("rid", *keep, "t_id", "t_label", "t_base", "t_grams", (F.col("pos") - F.col("t_pos")).alias("diagonal")).agg(
        F.min("pos").alias("first_word"), F.max("pos").alias("last_word"), F.collect_set("t_pos").alias("at")
    )
    # Neighbouring diagonals whose spans follow closely belong together; base phrases have to be whole on one diagonal.
    run = Window.partitionBy("rid", "t_id").orderBy("diagonal", "first_word")
    apart = F.coalesce(F.col("t_base") | (F.col("diagonal") - F.lag("diagonal").over(run) > merge_words) | (F.col("first_word") - F.lag("last_word").over(run) > F.col("t_grams")), F.lit(True))
    spans = votes.withColumn("run", F.sum(apart.cast("int")).over(run))
    return spans.groupBy("rid", *keep, "t_id", "t_label", "t_base", "t_grams", "run").agg(
        F.min("first_word").alias("first_word"), F.max("last_word").alias("last_word"), F.size(F.array_distinct(F.flatten(F.collect_list("at")))).alias("held")
    )


def scan_licenses(df: DataFrame, text: str = "text", key: str = "doc_id", phrases: dict[str, str] | None = None, templates: dict[str, str] | None = None, min_score: float = MIN_SCORE) -> DataFrame:
    """One row for each row of df: key, n_words, n_base, first_word, last_word, base_labels, labels, score, n_spans."""
    phrases, templates = phrases or BASE_PHRASES, TEMPLATES if templates is None else templates
    words = df.select(row_id().alias("rid"), F.col(key).alias("key"), words_of(text_of(text)).alias("words")).withColumn("n_words", F.size("words").cast("long"))
    spans = license_spans(df.sparkSession, words, phrases, templates)
    score = F.col("held") / F.col("t_grams")
    base = F.col("t_base") & (F.col("held") == F.col("t_grams"))
    short = (F.col("held") >= F.col("t_grams") - LOST_GRAMS) & (score >= LEAST_SCORE)
    own = ~F.col("t_base") & ((score >= min_score) | short)
    span = F.struct(score.alias("score"), F.col("first_word").alias("f"), F.col("last_word").alias("l"), F.col("t_label").alias("label"))
    out = spans.groupBy("rid", "key", "n_words").agg(
        F.count_if(base).alias("n_base"),
        F.min(F.when(base, F.col("first_word").cast("long"))).alias("first_word"),
        F.max(F.when(base, F.col("first_word").cast("long"))).alias("last_word"),
        F.array_sort(F.collect_set(F.when(base, F.col("t_label")))).alias("base"),
        F.collect_list(F.when(own, span)).alias("own"),
        F.max(F.when(base, F.lit(1.0))).alias("base_score"),
    )
    # A span below the least share gives way to a better one that it overlaps.
    beaten = lambda s: F.exists("own", lambda o: (o["score"] > s["score"]) & (o["f"] <= s["l"]) & (s["f"] <= o["l"]))
    out = out.withColumn("own", F.filter("own", lambda s: (s["score"] >= min_score) | ~beaten(s)))
    labels = F.array_sort(F.array_union("base", F.transform("own", lambda s: s["label"])))
    best = F.greatest(F.coalesce("base_score", F.lit(0.0)), F.coalesce(F.array_max(F.transform("own", lambda s: s["score"])), F.lit(0.0)))
    return out.select(F.col("key").alias(key), "n_words", "n_base", "first_word", "last_word", F.array_join("base", ",").alias("base_labels"), F.array_join(labels, ",").alias("labels"), best.alias("score"), (F.col("n_base") + F.size("own")).alias("n_spans"))


def op1_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents", "doc_id", "text"))
