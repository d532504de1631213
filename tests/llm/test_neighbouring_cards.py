from test_llm import luhn, plain_digits, pseudonyms


def test_a_card_beside_other_numbers(spark):
    payload = plain_digits("k", "card", "411111111111111")
    new = payload + next(str(x) for x in range(10) if luhn(payload + str(x)) == 0)
    four = " ".join(new[k : k + 4] for k in range(0, 16, 4))
    cases = {
        "4111 1111 1111 1111 12/25": f"{four} 12/25",
        "4111111111111111 123": f"{new} 123",
        "2 4111111111111111": f"2 {new}",
        "1 2 3 4 4111111111111111": f"1 2 3 4 {new}",
        "4111 1111 1111 1111 4111 1111 1111 1111": f"{four} {four}",
    }
    assert pseudonyms(spark, *cases) == [(v, 2 if k.count("4111") == 2 else 1) for k, v in cases.items()]
    (a, n),  = pseudonyms(spark, "4111111111111111 123-45-6789")
    assert n == 2 and a.startswith(new + " ") and "123-45-6789" not in a
