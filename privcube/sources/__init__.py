"""Where facts come from and where releases go."""
