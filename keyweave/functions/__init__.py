"""Column functions of keyword search."""
