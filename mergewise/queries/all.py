"""All registered queries outside the corpus operators."""

from mergewise.queries import QUERIES, SQL, entity, neighborhood, relational, streams  # noqa: F401
