"""Operations that a training-data pipeline needs, one module per operator.

Nothing outside this subpackage imports it.
"""
