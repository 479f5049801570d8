"""Cost and accuracy measures."""

from tilegraph.measures.measures import *  # noqa: F403
