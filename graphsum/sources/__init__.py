"""Readers, graph builders and the scratch and state stores."""
