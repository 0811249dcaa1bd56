"""Types to and from Spark schemas, DDL and JSON Schema. What Spark's types can't hold is lost only where asked for."""

from __future__ import annotations

from pyspark.sql import types as T

from shapefuse.types.algebra import addends, alt, simplify_array
from shapefuse.types.model import BOOL, NOTHING, NULL, NUM, REC, STR, Atom, Field, Rec, Rep, Type

_NUMBERS = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.FloatType, T.DoubleType, T.DecimalType)


def to_data_type(t: Type, on_union: str = "variant") -> T.DataType:
    """A Spark type that can hold every value. Null and absence fall together. A union of two or more kinds beside
    null becomes VARIANT, STRING, or an error."""
    parts = {k: p for k, p in addends(t).items() if k != NULL}
    if not parts:
        return T.NullType()
    if len(parts) > 1:
        if on_union == "fail":
            raise ValueError(f"no Spark type for a union of {', '.join(parts)}")
        return T.VariantType() if on_union == "variant" else T.StringType()
    (kind, part), = parts.items()
    if kind == REC:
        return T.StructType([T.StructField(k, to_data_type(f.type, on_union), f.optional or NULL in addends(f.type)) for k, f in sorted(part.fields.items())])
    if isinstance(part, Atom):
        return {BOOL: T.BooleanType(), NUM: T.DoubleType(), STR: T.StringType()}[kind]
    body = simplify_array(part)
    return T.ArrayType(to_data_type(body, on_union), NULL in addends(body) or body == NOTHING)


def to_struct_type(t: Type, on_union: str = "variant") -> T.StructType:
    """The schema for records of the type; a type that is no record gets a single column ``value``."""
    made = to_data_type(t, on_union)
    return made if isinstance(made, T.StructType) else T.StructType([T.StructField("value", made, True)])


def from_struct_type(schema: T.DataType) -> Type:
    """The type of the JSON that rows of a Spark schema become. Nullable columns may be null, and JSON writers leave
    nulls out, so they are optional."""
    if isinstance(schema, T.StructType):
        return Rec({f.name: Field(from_struct_type(f.dataType), f.nullable) for f in schema.fields})
    if isinstance(schema, T.ArrayType):
        body = from_struct_type(schema.elementType)
        return Rep(alt(addends(body) | {NULL: Atom(NULL)}) if schema.containsNull and body != NOTHING else body)
    if isinstance(schema, T.MapType):
        return Rec({})
    if isinstance(schema, T.BooleanType):
        return Atom(BOOL)
    if isinstance(schema, _NUMBERS):
        return Atom(NUM)
    return Atom(NULL) if isinstance(schema, T.NullType) else Atom(STR)


def to_ddl(t: Type, on_union: str = "variant") -> str:
    return ", ".join(f"`{f.name.replace('`', '``')}` {f.dataType.simpleString().upper() if not isinstance(f.dataType, (T.StructType, T.ArrayType)) else f.dataType.simpleString()}{'' if f.nullable else ' NOT NULL'}" for f in to_struct_type(t, on_union).fields)


def to_json_schema(t: Type) -> dict:
    """A JSON Schema document that accepts the same values."""

    def one(x: Type) -> dict:
        if isinstance(x, Atom):
            return {"type": {NULL: "null", BOOL: "boolean", NUM: "number", STR: "string"}[x.kind]}
        if isinstance(x, Rec):
            return {"type": "object", "properties": {k: whole(f.type) for k, f in sorted(x.fields.items())}, "required": sorted(k for k, f in x.fields.items() if not f.optional), "additionalProperties": False}
        if isinstance(x, Rep):
            return {"type": "array", "items": whole(x.body)} if x.body != NOTHING else {"type": "array", "maxItems": 0}
        return {"type": "array", "prefixItems": [whole(i) for i in x.items], "minItems": len(x.items), "maxItems": len(x.items)}

    def whole(x: Type) -> dict:
        parts = [one(p) for p in addends(x).values()]
        return parts[0] if len(parts) == 1 else {"anyOf": parts} if parts else {"not": {}}

    return {"$schema": "https://json-schema.org/draft/2020-12/schema"} | whole(t)
