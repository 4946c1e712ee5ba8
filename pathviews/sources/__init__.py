"""Graphs as node and edge tables: loaders, readers and writers, lazily fetched stores."""
