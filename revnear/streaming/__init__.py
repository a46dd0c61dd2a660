"""Streams of users against static sites; an addition, since the methods are for static sets."""
