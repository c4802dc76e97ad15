"""Licence scans: every window by the plain classifier, and notices as they stand in files."""

from __future__ import annotations

import pytest
from conftest import SMALL

from crowddedup.llm import licences

MIT = """Copyright (c) 2020 Some Person

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software."""
BSD = """# Redistribution and use in source and binary forms, with or without
# modification, are permitted provided that the following conditions are met:
#
# 1. Redistributions of source code must retain the above copyright notice, this
#    list of conditions and the following disclaimer."""
APACHE = """ * Licensed under the Apache License, Version 2.0 (the "License");
 * you may not use this file except in compliance with the License.
 *
 * Unless required by applicable law or agreed to in writing, software
 * distributed under the License is distributed on an "AS IS" BASIS,
 * WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied."""


@pytest.fixture(scope="module")
def model(spark):
    return licences.train(spark.read.parquet(f"{SMALL}/documents.parquet"))


@pytest.mark.parametrize("text, family", [(MIT, "mit"), (BSD, "bsd"), (APACHE, "apache-2.0"), ("x = 1\n// SPDX-License-Identifier: MIT", "mit"), ("SPDX-License-Identifier: GPL-3.0-or-later", "gpl-3.0")])
def test_notices_as_they_stand_in_files(model, text, family):
    assert {f["family"] for f in licences.find(model, [text])[0]} - {licences.UNKNOWN} == {family}


def test_every_window_is_classified(spark, model):
    """The bound on a window's sum drops nothing that the plain classifier would find."""
    texts = [r.text for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()] + [MIT, BSD, APACHE, "", None, "license " * 300]
    told = [p for t in texts for _, lines in licences.paragraphs(t) for p in licences.passages(lines)]
    owner, start, p = model.probabilities(told)
    want = [[] for _ in told]
    for o, s, row in zip(owner.tolist(), start.tolist(), p, strict=True):
        k = int(row.argmax())
        if k != licences.AT_NONE:
            want[o].append((model.confirmed(told[o], s, k, float(row[k]))[0], round(float(row[k]), 6)))
    got = [[(f, round(sure, 6)) for f, sure in found] for found in model.classify(told)]
    assert got == want and sum(map(bool, want)) >= 5


def test_windows_cover_long_passages():
    said = [f"w{i}" for i in range(150)]
    h, window, owner, start = licences.windows([" ".join(said), "one two", ""])
    assert owner.tolist() == [0, 0, 0, 0, 1, 2] and start.tolist() == [0, 32, 64, 96, 0, 0]
    # every run of words of a window's first half stands in it with the next half
    assert (window == 4).sum() == 3 and (window == 5).sum() == 0 and (window == 0).sum() == 3 * 64
