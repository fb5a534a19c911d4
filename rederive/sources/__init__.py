"""Extent streams, manifests and file formats."""
