"""Readers, schemas and planted inputs."""
