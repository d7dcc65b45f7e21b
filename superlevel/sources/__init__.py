"""Readers, writers and field builders."""
