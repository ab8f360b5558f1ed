"""Column functions: element codes, signatures, submasks, set predicates, set builders."""
