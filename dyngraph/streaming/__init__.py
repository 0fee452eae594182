"""Update streams and the stores they maintain."""
