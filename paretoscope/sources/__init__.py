"""Readers, writers and generators of inputs."""
