"""The schema language: terms, their merge, membership, text, size and conversion."""

from shapefuse.types.algebra import addends, alt, fuse, fuse_all, fuse_kind, is_normal, match_kinds, simplify_array, starred
from shapefuse.types.model import ARR, BOOL, NOTHING, NULL, NUM, REC, STR, Alt, Atom, Field, Rec, Rep, Tup, Type
from shapefuse.types.semantics import accepts, is_subtype
from shapefuse.types.size import node_count
from shapefuse.types.text import parse_type, pretty, render

__all__ = ["ARR", "BOOL", "NOTHING", "NULL", "NUM", "REC", "STR", "Alt", "Atom", "Field", "Rec", "Rep", "Tup", "Type", "accepts", "addends", "alt", "fuse", "fuse_all", "fuse_kind", "is_normal", "is_subtype", "match_kinds", "node_count", "parse_type", "pretty", "render", "simplify_array", "starred"]
