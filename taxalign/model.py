"""Declared schemas of every relation the methods work on."""

from __future__ import annotations

ENTITY = "side string, ent_id string, name string, norm string"
MEMBER = "side string, cat_id string, ent_id string"
ISA = "side string, child_cat string, parent_cat string, p double"
ATTR = "side string, cat_id string, attr string, f double"
CLAIM = "source string, x string, y string, t long, score double"
EDGE = "u string, v string, w double"
BAG = "bag_id string, source string, clean boolean, node string, key string"
CATPAIR = "c1 string, c2 string, ovl long, fe double, fa double, sim double"
LABEL = "node string, comp long"
MAPPING = "mention string, entity string, score double"
GOLD = "mention string, entity string"
REPORT = "pair string, method string, theta double, precision double, recall double, size long"
