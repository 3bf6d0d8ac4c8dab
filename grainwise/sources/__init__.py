"""Declared schemas, table readers and sinks, and fact builders."""
