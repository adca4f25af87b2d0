"""Readers, writers and network builders."""
